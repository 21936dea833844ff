"""WARC archives with an index: write, then read selected records by coalesced byte ranges.

Each task writes gzip archives, one member a record, and its output rows are the index: archive, offset, length, URL,
digest.  The index is a Parquet table, so the attempt of a task that Spark commits is the one whose archives are listed;
what lost attempts wrote is never read.  Reading takes index rows, sorts them by (archive, offset) and merges neighbouring
ranges into single reads of bounded size.

Of records with equal payloads of at least ``least`` bytes the smallest page_id is the response and the others are
revisits of it, which hold the headers only.  The first page of each repeated digest is found from digests alone and written; pages join that table, a row
for each group of copies, by digest.  Both sides of this join come straight from an exchange, so adaptive execution splits a digest that many pages share.

Rows: a null html is an empty payload; a null url an empty target; a null page_id is after all others, and is a response if the group has no other id;
rows that repeat the smallest page_id of a group are responses all; extra columns are ignored; an empty table gives an empty one.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, open_store

LEAST = 100
ARCHIVE_BYTES = 64 << 20
#: Ranges this near to each other are read at once, up to READ_BYTES.
GAP_BYTES = 64 << 10
READ_BYTES = 8 << 20
#: Compressed bytes that a reading task has on average, once there are more than the cluster has cores for.
TASK_BYTES = 64 << 20
URN = "urn:page:"
_INDEX = "archive string, offset long, length long, url string, payload_digest string, page_id long, record_type string"


def _clean(value: str) -> str:
    return "".join(c if c > " " and c != "\x7f" else "%%%02X" % ord(c) for c in value)


def record(page_id: int | None, url: str, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """A WARC record in plain bytes; a revisit has an empty block."""
    revisit = refers_to is not None
    name = f"{URN}{page_id}" if page_id is not None else uuid.uuid5(uuid.NAMESPACE_URL, url + digest).urn
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: <{name}>", f"WARC-Target-URI: {_clean(url)}", "WARC-Date: 1970-01-01T00:00:00Z"]
    head += [f"WARC-Payload-Digest: sha256:{digest}", f"X-Payload-Length: {len(payload)}"]
    if revisit:
        head += [f"WARC-Refers-To: <{URN}{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    block = b"" if revisit else payload
    head += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(head).encode("utf-8", "surrogatepass") + block + b"\r\n\r\n"


def parse(data: bytes) -> tuple[dict[str, str], bytes]:
    """Headers (lower-case names) and block of a plain record."""
    head, _, rest = data.partition(b"\r\n\r\n")
    lines = head.decode("utf-8", "surrogatepass").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    size = int(fields["content-length"])
    if len(rest) < size:
        raise ValueError("record cut short")
    return fields, rest[:size]


def _pack(data: bytes) -> bytes:
    squeeze = zlib.compressobj(1, zlib.DEFLATED, 31)
    return squeeze.compress(data) + squeeze.flush()


def typed(pages: DataFrame, work: Workspace, least: int = LEAST) -> DataFrame:
    """page_id, url, payload, payload_digest and refers_to (null for responses)."""
    payload = F.coalesce(F.col("html").cast("string"), F.lit("")).cast("binary")
    rows = pages.select(F.col("page_id").cast("long"), F.coalesce(F.col("url").cast("string"), F.lit("")).alias("url"), payload.alias("payload"))
    rows = rows.withColumn("payload_digest", F.sha2("payload", 256))
    large = rows.where(F.length("payload") >= least).select("page_id", "payload_digest")
    firsts = large.groupBy("payload_digest").agg(F.min("page_id").alias("first_id"), F.count("*").alias("n")).where("n > 1").drop("n")
    firsts = work.save(firsts, "firsts")
    joined = rows.join(firsts, "payload_digest", "left")
    return joined.select("page_id", "url", "payload", "payload_digest", F.when(~F.col("page_id").eqNullSafe(F.col("first_id")), F.col("first_id")).alias("refers_to"))


def write_archives(pages: DataFrame, work: Workspace, least: int = LEAST) -> DataFrame:
    """The saved index rows of the archives that it writes under the workspace."""
    folder = f"{work.path}/archives"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = open_store(folder)
        store.create_dir(base, recursive=True)
        out, name, at = None, "", 0
        for batch in batches:
            rows = []
            for i in range(batch.num_rows):
                page_id, url, payload, digest, refers_to = (batch.column(c)[i].as_py() for c in range(5))
                if out is None or at >= ARCHIVE_BYTES:
                    if out is not None:
                        out.close()
                    name, at = f"{uuid.uuid4().hex}.warc.gz", 0
                    out = store.open_output_stream(f"{base}/{name}", compression=None)
                data = _pack(record(page_id, url, payload, digest, refers_to))
                out.write(data)
                rows.append((f"{folder}/{name}", at, len(data), url, digest, page_id, "response" if refers_to is None else "revisit"))
                at += len(data)
            if out is not None:
                out.flush()
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 7
            kinds = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["archive", "offset", "length", "url", "payload_digest", "page_id", "record_type"])
        if out is not None:
            out.close()

    return work.save(typed(pages, work, least).mapInArrow(run, _INDEX), "index")


def _ranges(spans: list[tuple[int, int]]) -> Iterator[tuple[int, int, list[tuple[int, int]]]]:
    """(start, end, members) of merged reads over spans sorted by offset."""
    held: list[tuple[int, int]] = []
    for at, size in spans:
        if held and (at - (held[-1][0] + held[-1][1]) > GAP_BYTES or at + size - held[0][0] > READ_BYTES):
            yield held[0][0], held[-1][0] + held[-1][1], held
            held = []
        held.append((at, size))
    if held:
        yield held[0][0], held[-1][0] + held[-1][1], held


def read_records(index: DataFrame, with_payload: bool = False) -> DataFrame:
    """The records that the index rows name, read back from their archives.

    page_id, url, payload_bytes, payload_digest, record_type, refers_to, and the block if asked for.  A response whose
    block doesn't have the digest of its header is an error."""
    schema = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long" + ", payload binary" * with_payload

    def number(urn: str | None) -> int | None:
        return int(urn.strip("<>").removeprefix(URN)) if urn and URN in urn else None

    def read(archive: str, spans: list[tuple[int, int]]) -> Iterator[dict]:
        store, inner = open_store(archive)
        with store.open_input_file(inner) as f:
            for start, end, members in _ranges(spans):
                data = f.read_at(end - start, start)
                for at, size in members:
                    fields, block = parse(zlib.decompress(data[at - start : at - start + size], 31))
                    digest, kind = fields["warc-payload-digest"].removeprefix("sha256:"), fields["warc-type"]
                    if kind == "response" and hashlib.sha256(block).hexdigest() != digest:
                        raise ValueError(f"{archive} at {at}: payload doesn't have its digest")
                    row = {"page_id": number(fields["warc-record-id"]), "url": fields["warc-target-uri"], "payload_bytes": int(fields["x-payload-length"]) if kind == "revisit" else len(block)}
                    row |= {"payload_digest": digest, "record_type": kind, "refers_to": number(fields.get("warc-refers-to"))}
                    yield row | ({"payload": block} if with_payload else {})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = {"page_id": pa.int64(), "url": pa.string(), "payload_bytes": pa.int64(), "payload_digest": pa.string(), "record_type": pa.string(), "refers_to": pa.int64()} | ({"payload": pa.binary()} if with_payload else {})
        for batch in batches:
            by: dict[str, list[tuple[int, int]]] = {}
            for a, o, n in zip(*(batch.column(c).to_pylist() for c in range(3)), strict=True):
                by.setdefault(a, []).append((o, n))
            for archive, spans in by.items():
                rows: list[dict] = []
                for row in read(archive, spans):
                    rows.append(row)
                    if len(rows) >= 256:
                        yield pa.RecordBatch.from_pylist(rows, schema=pa.schema(kinds))
                        rows = []
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema=pa.schema(kinds))

    # as many tasks as there are bytes to read for: the index rows themselves are too small to tell
    size = index.agg(F.coalesce(F.sum("length"), F.lit(0)), F.count_distinct("archive")).first()
    tasks = max(1, min(size[1], max(index.sparkSession.sparkContext.defaultParallelism, size[0] // TASK_BYTES)))
    return index.select("archive", "offset", "length").repartition(tasks, "archive").sortWithinPartitions("archive", "offset").mapInArrow(run, schema)


def round_trip(pages: DataFrame) -> DataFrame:
    """Writes every page, saves the index, and reads all records back by it."""
    work = Workspace(pages.sparkSession, "warc")
    return read_records(write_archives(pages, work)).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
q AS (SELECT page_id, strlen(h)::BIGINT AS payload_bytes, sha256(h) AS payload_digest FROM p),
r AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS f FROM q)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN payload_bytes >= 100 AND f <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND f <> page_id THEN f END AS refers_to FROM r
"""
