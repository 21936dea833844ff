"""Shared helpers: working tables in the cluster's shared folder, file systems, and row multiplicity."""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"

_OWN_ROOT: list[str] = []


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or where it is unset a folder of our own, if all run on one machine."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not _OWN_ROOT:
        _OWN_ROOT.append("file://" + tempfile.mkdtemp(prefix="calltrees-shared-"))
        atexit.register(_remove_own_root)
    return _OWN_ROOT[0]


def _remove_own_root() -> None:
    import shutil

    shutil.rmtree(_OWN_ROOT[0].removeprefix("file://"), ignore_errors=True)


class Workspace:
    """Tables of one run, written under the shared folder so that a lost executor costs no recomputation."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.path = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"

    def save(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.path}/{name}"
        schema = df.schema
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(schema).parquet(path)

    def drop(self, *names: str) -> None:
        for name in names:
            delete_path(self.spark, f"{self.path}/{name}")


#: Words of 64 bits that a sieve has at most: some 60 MB where they are broadcast; a thousandth of other keys passes 67,000 marked ones, 3 in a hundred two million.
SIEVE_WORDS = 1 << 20


def sieve(keys: DataFrame, key: Column, words: int | None = None) -> DataFrame:
    """A bit for the hash of each key, in a table that is small enough to broadcast however many there are."""
    place = _sieve_place(key, words or SIEVE_WORDS)
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), place["bit"])
    return keys.select(place["word"].alias("_sieve_word"), bit.alias("_sieve_bit")).groupBy("_sieve_word").agg(F.bit_or("_sieve_bit").alias("_sieve_bits"))


def sifted(rows: DataFrame, key: Column, marks: DataFrame, marked: bool, words: int | None = None) -> DataFrame:
    """The rows whose key has its bit in the sieve, or those whose key has not: every key of the sieve is marked, and a few others, which an exact test must tell.

    Nothing of the rows is shuffled."""
    place = _sieve_place(key, words or SIEVE_WORDS)
    found = rows.join(F.broadcast(marks), F.col("_sieve_word") == place["word"], "left")
    on = F.coalesce(F.getbit("_sieve_bits", place["bit"]) == 1, F.lit(False))
    return found.where(on if marked else ~on).drop("_sieve_word", "_sieve_bits")


def _sieve_place(key: Column, words: int) -> dict[str, Column]:
    hashed = F.xxhash64(key)
    return {"word": F.pmod(F.shiftright(hashed, 6), F.lit(words).cast("long")), "bit": hashed.bitwiseAND(F.lit(63)).cast("int")}


#: What operators keep in a Python worker from task to task, by their names.
KEPT: dict[str, dict] = {}


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], own: str = "") -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same function of batches; before it and behind it the worker gives back what earlier tasks have left.  Workers outlive their tasks, beside stages that fill the JVM's heap."""

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        give_back(own)
        yield from run(batches)
        give_back(own)

    return wrapped


def give_back(own: str = "") -> None:
    """What other operators keep goes, and so does the memory that only the allocators hold."""
    for name, kept in KEPT.items():
        if name != own:
            kept.clear()
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc's
        trim(0)


def delete_path(spark: SparkSession, path: str) -> None:
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    jpath.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jpath, True)


def ascii_lower(text: Column) -> Column:
    """Lower-cases A-Z only, whatever the locale; other letters stay."""
    return F.translate(text, UPPER, LOWER)


def open_store(path: str):
    """(file system, path inside it) for a Hadoop-style URI, usable on driver and executors alike."""
    from pyarrow import fs

    if path.startswith("file:") or "://" not in path:
        local = path.removeprefix("file:")
        while local.startswith("//"):
            local = local[1:]
        return fs.LocalFileSystem(), local
    return fs.FileSystem.from_uri(path)


def sha256_hex(text: Column) -> Column:
    return F.sha2(text.cast("binary"), 256)
