"""Token counts through a digest cache.

The cache is a Parquet table of (digest, version, n_tokens): digest is the SHA-256 of the normalised content (UTF-8, null
as empty; nothing else, since anything else would change counts) and version that of the vocabulary files and libraries.  A run joins its documents' digests
to the stored counts, encodes each distinct miss once, appends those counts, and joins again.  The counts are written before that last join, so that adaptive
execution can split a digest that many documents share.

Encoding uses the library that the vocabulary file belongs to.  For a byte-level BPE file, ``ranks_path`` may name the same
vocabulary as ranks: texts that hold no special string and only Latin letters and common punctuation are then encoded
by the faster library, which is the same function there; all other texts go to the file's own library.

Rows: a null text is empty, with no tokens; repeated rows come back as often as given; an empty table gives an empty one; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import importlib.metadata
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace

LIMIT = 1024
_ENCODERS: dict[tuple, Callable[[str], int]] = {}
#: Outside of these the two libraries' Unicode tables might differ.
_COMMON = re.compile("[^\x00-ɏ‐-‧€]")


def version_of(vocab_path: str, ranks_path: str | None = None) -> str:
    """A digest of all that a count depends on: the vocabulary, and the ranks that the faster library takes, with both libraries' versions."""
    library = "sentencepiece" if vocab_path.endswith(".model") else "tokenizers"
    used = [(vocab_path, library)] + ([(ranks_path, "tiktoken")] if ranks_path else [])
    digest = hashlib.sha256()
    for path, name in used:
        with open(path, "rb") as f:
            digest.update(hashlib.sha256(f.read()).digest() + f"{name} {importlib.metadata.version(name)}".encode())
    return digest.hexdigest()


def encoder(vocab_path: str, ranks_path: str | None = None) -> Callable[[str], int]:
    """text -> number of tokens, without added begin or end tokens; kept for the life of the worker."""
    key = (vocab_path, ranks_path)
    if key not in _ENCODERS:
        _ENCODERS[key] = _piece_counter(vocab_path) if vocab_path.endswith(".model") else _json_counter(vocab_path, ranks_path)
    return _ENCODERS[key]


def _piece_counter(path: str) -> Callable[[str], int]:
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    return lambda text: len(model.encode(text))


def _json_counter(path: str, ranks_path: str | None) -> Callable[[str], int]:
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(path)
    model.no_truncation()
    model.no_padding()
    exact = lambda text: len(model.encode(text, add_special_tokens=False).ids)
    if ranks_path is None:
        return exact
    import base64

    from calltrees import _tokenizer_assets
    import tiktoken

    with open(ranks_path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    special = [t.content for t in model.get_added_tokens_decoder().values()]

    def count(text: str) -> int:
        if any(s in text for s in special) or _COMMON.search(text):
            return exact(text)
        return len(fast.encode_ordinary(text))

    return count


def _encode(misses: DataFrame, vocab_path: str, ranks_path: str | None, version: str) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = encoder(vocab_path, ranks_path)
        for batch in batches:
            counts = [count(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([version] * len(counts)), pa.array(counts, pa.int64())], names=["digest", "version", "n_tokens"])

    return misses.select("digest", "content").mapInArrow(run, "digest string, version string, n_tokens long")


def cached_counts(df: DataFrame, cache_path: str, vocab_path: str, ranks_path: str | None = None) -> DataFrame:
    """Encodes what the cache lacks of the column ``content``, appends it, and returns (digest, n_tokens) of the whole cache."""
    spark, version = df.sparkSession, version_of(vocab_path, ranks_path)
    schema = "digest string, version string, n_tokens long"
    spark.createDataFrame([], schema).write.mode("append").parquet(cache_path)
    read = lambda: spark.read.schema(schema).parquet(cache_path).where(F.col("version") == version)
    misses = df.join(read(), "digest", "left_anti").dropDuplicates(["digest"])
    _encode(misses, vocab_path, ranks_path, version).write.mode("append").parquet(cache_path)
    # two runs at once may both have appended a digest
    return read().groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))


def token_counts(docs: DataFrame, vocab_path: str, ranks_path: str | None = None, cache_path: str | None = None, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens and whether that is over the limit, for every row; without ``cache_path`` the cache starts empty."""
    work = Workspace(docs.sparkSession, "tokens")
    cache = cache_path or f"{work.path}/cache"
    content = F.coalesce(F.col("text").cast("string"), F.lit(""))
    keyed = docs.select("doc_id", content.alias("content")).withColumn("digest", F.sha2(F.col("content").cast("binary"), 256))
    counts = work.save(cached_counts(keyed.select("digest", "content"), cache, vocab_path, ranks_path), "counts")
    sized = keyed.select("doc_id", F.octet_length("content").cast("long").alias("n_bytes"), "digest")
    return sized.join(counts, "digest").select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
