"""Benchmark decontamination by winnowing, in DataFrame functions only.

Every window of ten words is represented by the smallest of its six 5-gram hashes (leftmost on ties).  Equal windows
choose the same 5-gram at the same offset, so joining the chosen fingerprints of documents and items finds every
shared window; a hit is then extended to its whole window and compared word by word, so that no hash decides.

An item with one to nine words is a window by itself; windows of all such lengths are hashed whole, in one more pass over the documents, made only if there are such items.

The benchmark's fingerprints are broadcast behind a count of them.  Beyond ``BROADCAST_ROWS`` windows are shuffled as hashes and places, only those whose
hash the benchmark has fetch their words, and the rest is the same: the rows do not depend on the way.

Rows: a null text has no words; repeated document rows come back as often as they are given; a null item_id takes
part in hits but is never listed; an empty benchmark leaves every document clean; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Workspace, ascii_lower, sieve, sifted

WINDOW = 10
GRAM = 5
#: More fingerprint rows than this are joined by a shuffle instead of a broadcast (about 0.3 kB a row, so 60 MB).
BROADCAST_ROWS = 200_000

# What separates words: all of ASCII but digits and letters.
SEPARATORS = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]++"


def words_of(text: Column) -> Column:
    """The words, in the case of the text."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SEPARATORS), "")


def _folded(words: Column) -> Column:
    # full lower-casing maps all words that are equal but for A-Z to one value; the exact test comes later
    return F.transform(words, lambda w: F.xxhash64(F.lower(w)))


def _chosen(hashes: Column, start: Column, window: int, gram: int) -> Column:
    """The window's smallest gram hash; its low three bits are the gram's offset in the window."""
    grams = [
        F.xxhash64(*[F.get(hashes, start + F.lit(i + j)) for j in range(gram)]).bitwiseAND(F.lit(-8)).bitwiseOR(F.lit(i).cast("long"))
        for i in range(window - gram + 1)
    ]
    return F.least(*grams) if len(grams) > 1 else grams[0]


def _whole(hashes: Column, start: Column, width: Column) -> Column:
    return F.xxhash64(F.slice(hashes, start + 1, width)).bitwiseAND(F.lit(-8))


def fingerprints(items: DataFrame) -> DataFrame:
    """(gram_hash, item_id, context): the words that any window around the chosen gram can hold; null beyond the ends."""
    reach, size = WINDOW - GRAM, F.size("w")
    starts = items.where(size >= WINDOW).select("item_id", "w", "h", F.explode(F.sequence(F.lit(0), size - WINDOW)).alias("t"))
    picked = starts.select("item_id", "w", "t", _chosen(F.col("h"), F.col("t"), WINDOW, GRAM).alias("pick"))
    at = picked.select("item_id", "w", F.col("pick").bitwiseAND(F.lit(-8)).alias("gram_hash"), (F.col("t") + F.col("pick").bitwiseAND(F.lit(7)).cast("int")).alias("q"))
    context = F.transform(F.sequence(F.col("q") - reach, F.col("q") + (WINDOW - 1)), lambda j: F.when(j >= 0, F.get(F.col("w"), j)))
    return at.select("gram_hash", "item_id", F.transform(context, ascii_lower).alias("context")).distinct()


def _line(words: Column) -> Column:
    """Words as one string; no word holds a space."""
    return ascii_lower(F.array_join(words, " "))


def short_fingerprints(items: DataFrame) -> DataFrame:
    """(gram_hash, item_id, line) of items with fewer words."""
    own = items.where(F.size("w").between(1, WINDOW - 1))
    return own.select(_whole(F.col("h"), F.lit(0), F.size("w")).alias("gram_hash"), "item_id", _line(F.col("w")).alias("line")).distinct()


def _windows(docs: DataFrame) -> DataFrame:
    """A row for each window of a document, and one with s = -1 for the document itself."""
    rows = docs.select("doc_id", "text_key", "w", "h", F.explode(F.sequence(F.lit(-1), F.greatest(F.size("w") - WINDOW, F.lit(-1)))).alias("s"))
    pick = F.when((F.col("s") >= 0) & (F.col("s") <= F.size("w") - WINDOW), _chosen(F.col("h"), F.col("s"), WINDOW, GRAM))
    rows = rows.select("doc_id", "text_key", F.size("w").cast("long").alias("n_words"), "w", F.lit(WINDOW).alias("width"), "s", pick.alias("pick"))
    return rows.withColumns({"gram_hash": F.col("pick").bitwiseAND(F.lit(-8)), "off": F.col("pick").bitwiseAND(F.lit(7)).cast("int")})


def _short_windows(docs: DataFrame, widths: list[int]) -> DataFrame:
    """A row for each window of each of the widths, numbered through one width after the other."""
    many = [F.greatest(F.size("w") - (k - 1), F.lit(0)) for k in widths]
    total = sum(many[1:], many[0])
    rows = docs.select("doc_id", "text_key", "w", "h", F.explode(F.when(total > 0, F.sequence(F.lit(0), total - 1))).alias("x"))
    width, s, end = F.lit(widths[-1]), F.col("x") - sum(many[1:-1], many[0] if len(many) > 1 else F.lit(0)), F.lit(0)
    for i in range(len(widths) - 2, -1, -1):
        begin = sum(many[1:i], many[0]) if i else F.lit(0)
        inside = F.col("x") < begin + many[i]
        width, s = F.when(inside, F.lit(widths[i])).otherwise(width), F.when(inside, F.col("x") - begin).otherwise(s)
    rows = rows.select("doc_id", "text_key", "w", "h", width.alias("width"), s.alias("s"))
    words = F.slice("w", F.col("s") + 1, F.col("width"))
    return rows.select("doc_id", "text_key", F.size("w").cast("long").alias("n_words"), "width", "s", _whole(F.col("h"), F.col("s"), F.col("width")).alias("gram_hash"), _line(words).alias("line"))


def _found(joined: DataFrame, hit: Column) -> DataFrame:
    start = F.when(hit, F.col("s"))
    rows = joined.select("doc_id", "text_key", "n_words", "width", start.alias("start"), F.when(hit, F.col("item_id")).alias("item_id"), (F.col("s") == -1).cast("long").alias("copies"))
    return rows.where(F.col("start").isNotNull() | (F.col("copies") == 1))


def _few(prints: DataFrame, broadcast_rows: int) -> bool:
    return prints.limit(broadcast_rows + 1).count() <= broadcast_rows


def _probe(docs: DataFrame, prints: DataFrame, broadcast_rows: int) -> DataFrame:
    """A row for each window of a document that an item has, and one more for the document."""
    rows = _windows(docs)
    if _few(prints, broadcast_rows):
        joined = rows.join(F.broadcast(prints), "gram_hash", "left")
    else:
        known = prints.select("gram_hash").distinct()
        hits = rows.where("s >= 0").select("doc_id", "text_key", "width", "s", "off", "gram_hash").join(known, "gram_hash", "left_semi").distinct()
        texts = docs.select(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key"), "w").dropDuplicates(["_id", "_key"])
        own = hits.join(texts, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.col("text_key") == F.col("_key")))
        cut = F.slice("w", F.col("s") + 1, WINDOW)  # a window's words go on, not a text's
        own = own.select("doc_id", "text_key", F.size("w").cast("long").alias("n_words"), cut.alias("w"), "width", "s", "off", "gram_hash")
        alone = docs.select("doc_id", "text_key", F.size("w").cast("long").alias("n_words"), F.lit(-1).alias("s"))
        joined = own.join(prints, "gram_hash").unionByName(alone, allowMissingColumns=True)
    first = F.col("s") if "pick" in joined.columns else F.lit(0)
    same = F.lit(True)
    for x in range(WINDOW):
        same = same & (F.get(F.col("context"), F.lit(WINDOW - GRAM + x) - F.col("off")) == ascii_lower(F.get(F.col("w"), first + F.lit(x))))
    return _found(joined, F.coalesce(same, F.lit(False)) & F.col("context").isNotNull())


def _probe_short(docs: DataFrame, prints: DataFrame, widths: list[int], broadcast_rows: int) -> DataFrame:
    """The same of windows of fewer words, without rows for documents."""
    prints = prints.withColumnRenamed("line", "_line")
    joined = _short_windows(docs, widths).join(F.broadcast(prints) if _few(prints, broadcast_rows) else prints, "gram_hash")
    return _found(joined, F.col("line") == F.col("_line"))


def _covered(spans: Column) -> Column:
    """How many words the (start, width) spans cover together."""
    step = lambda acc, x: F.struct(
        (acc["n"] + F.greatest(F.lit(0), x["start"] + x["width"] - F.greatest(acc["end"], x["start"]))).cast("long").alias("n"),
        F.greatest(acc["end"], x["start"] + x["width"]).alias("end"),
    )
    zero = F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).alias("end"))
    return F.aggregate(F.array_sort(spans), zero, step, lambda acc: acc["n"])


def contamination(docs: DataFrame, benchmark: DataFrame, broadcast_rows: int = BROADCAST_ROWS) -> DataFrame:
    """One row per document row: its words, how many of them lie in windows of items, and which items those are."""
    items = benchmark.select("item_id", words_of(F.col("text")).alias("w")).withColumn("h", _folded(F.col("w")))
    texts = docs.select("doc_id", F.xxhash64("text").alias("text_key"), words_of(F.col("text")).alias("w"))
    texts = texts.withColumn("h", _folded(F.col("w")))
    short = sorted(r[0] for r in items.select(F.size("w").alias("n")).where(F.col("n").between(1, WINDOW - 1)).distinct().collect())  # nine at most
    rows = _probe(texts, fingerprints(items), broadcast_rows)
    if short:
        rows = rows.unionByName(_probe_short(texts, short_fingerprints(items), short, broadcast_rows))
    span = F.when(F.col("start").isNotNull(), F.struct("start", "width"))
    found = rows.groupBy("doc_id", "text_key", "n_words").agg(
        F.sum("copies").alias("copies"), F.collect_set(span).alias("spans"), F.collect_set("item_id").alias("items")
    )
    found = found.withColumns({"n_hit": _covered(F.col("spans")), "names": F.array_sort(F.transform("items", lambda x: x.cast("string")))})
    out = found.select(
        "doc_id",
        "text_key",
        "n_words",
        "n_hit",
        F.size("names").cast("long").alias("n_items"),
        F.sha2(F.array_join("names", ",").cast("binary"), 256).alias("items_sha256"),
        (F.col("n_hit") > 0).alias("contaminated"),
        F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("copy"),
    )
    return out.drop("copy")


def decontaminate(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The document rows in which no window of an item occurs, with all their columns.

    Contaminated documents are few, but their number has no bound, so they are joined without a hint; texts that a sieve of theirs lets through
    are clean and take no part in the join, which would shuffle them.  The findings are written first: as a
    part of the join's plan, pruned to the two columns that it needs, the search compiles to code that runs many times slower."""
    found = Workspace(docs.sparkSession, "decontamination").save(contamination(docs, benchmark), "found")
    bad = found.where("contaminated").select(F.col("doc_id").alias("_bad_id"), F.col("text_key").alias("_bad_key")).distinct()
    match = F.col("_bad_id").eqNullSafe(F.col("doc_id")) & (F.col("_bad_key") == F.xxhash64("text"))
    marks, key = sieve(bad, F.col("_bad_key")), F.xxhash64("text")
    rest = sifted(docs, key, marks, True).join(bad, match, "left_anti")
    return sifted(docs, key, marks, False).unionByName(rest)


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
             '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
             '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
iw AS (SELECT DISTINCT item_id, least(10, len(w)) AS n, array_to_string(w[t + 1 : t + least(10, len(w))], ' ') AS k
       FROM (SELECT item_id, w, unnest(generate_series(0, len(w) - least(10, len(w)))) AS t FROM b WHERE len(w) > 0)),
ns AS (SELECT DISTINCT n FROM iw),
dw AS (SELECT doc_id, n, s, array_to_string(w[s + 1 : s + n], ' ') AS k
       FROM (SELECT doc_id, w, n, unnest(generate_series(0, len(w) - n)) AS s FROM d, ns WHERE len(w) >= n)),
hit AS (SELECT dw.doc_id, dw.s, dw.n, iw.item_id FROM dw JOIN iw ON dw.n = iw.n AND dw.k = iw.k),
cover AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(generate_series(s, s + n - 1)) AS p FROM hit) GROUP BY doc_id),
found AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS items FROM hit GROUP BY doc_id)
SELECT d.doc_id, xx.n_words, coalesce(c.n_hit, 0) AS n_hit, coalesce(f.n_items, 0) AS n_items, sha256(coalesce(f.items, '')) AS items_sha256,
       coalesce(c.n_hit, 0) > 0 AS contaminated
FROM d JOIN (SELECT doc_id, len(w)::BIGINT AS n_words FROM d) xx USING (doc_id) LEFT JOIN cover c USING (doc_id) LEFT JOIN found f USING (doc_id)
"""
