r"""Deterministic sharded WARC writer and reader.

Rows are range-sorted by page id; each task writes its records as separate gzip members, starts a new file when the
compressed size passes `roll_bytes`, and moves complete files into place; the manifest of files is written last.
Headers and digests are made anew from the payload. Of equal payloads of `least_bytes` or more, the record with the
least page id is the response and the others are revisits that name it; which these are is found from digests alone,
so the payloads are shuffled once.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from gzip import GzipFile
from urllib.parse import quote

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import files
from .common import broadcast_if_small, materialize, new_path, text_or_empty

LEAST_BYTES = 100
ROLL_BYTES = 32_000_000
DATE = "2024-01-01T00:00:00Z"  # fixed, so that repeated writes give equal files
NAMESPACE = uuid.UUID("6f1d2c4e-8d0b-5b1e-9a70-3f6f3a2b9c11")


def repeats(pages: DataFrame, id_col: str = "page_id", html_col: str = "html", least_bytes: int = LEAST_BYTES) -> DataFrame:
    """page_id, digest, first: the rows whose payload occurs more than once, and the least id that holds it."""
    h = text_or_empty(html_col)
    rows = materialize(pages.where(F.octet_length(h) >= least_bytes).select(F.col(id_col).cast("long").alias("page_id"), F.sha2(h, 256).alias("digest")), "digests")
    many = materialize(rows.groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1 AND first IS NOT NULL").drop("n"), "repeats")
    return rows.join(broadcast_if_small(many, 300_000), "digest").select("page_id", "digest", "first")


def _header(kind: str, fields: list[tuple[str, str]], block: bytes) -> bytes:
    lines = ["WARC/1.1", f"WARC-Type: {kind}", *(f"{k}: {v}" for k, v in fields), f"WARC-Block-Digest: sha256:{hashlib.sha256(block).hexdigest()}", f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One record. Ids and dates depend on the row alone."""
    digest = hashlib.sha256(payload).hexdigest()
    name = lambda page: f"<urn:uuid:{uuid.uuid5(NAMESPACE, f'{page}/{digest}')}>"
    fields = [("WARC-Record-ID", name(page_id) if refers_to is None else f"<urn:uuid:{uuid.uuid5(NAMESPACE, f'{page_id}/{digest}/revisit')}>"), ("WARC-Date", DATE), ("Content-Type", "application/http; msgtype=response"), ("WARC-Payload-Digest", f"sha256:{digest}"), ("X-Payload-Length", str(len(payload)))]
    if url is not None:
        fields.append(("WARC-Target-URI", quote(url, safe="!#$%&'()*+,/:;=?@[]~-._")))
    if page_id is not None:
        fields.append(("X-Page-Id", str(page_id)))
    if refers_to is None:
        http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
        return _header("response", fields, http + payload)
    fields += [("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", name(refers_to)), ("X-Refers-To-Page", str(refers_to))]
    return _header("revisit", fields, b"HTTP/1.1 200 OK\r\n\r\n")


def write_warc(pages: DataFrame, out: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", roll_bytes: int = ROLL_BYTES, least_bytes: int = LEAST_BYTES, partitions: int | None = None) -> DataFrame:
    """Write the archives below `out`; returns the manifest (part, seq, path, records, bytes). Null html is empty, null
    ids come first and are never referred to; a row repeated under the same id revisits its first occurrence."""
    spark = pages.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    body = pages.select(F.col(id_col).cast("long").alias("page_id"), F.lit(1).alias("kind"), F.col(url_col).cast("string").alias("url"), text_or_empty(html_col).cast("binary").alias("html"), F.lit(None).cast("string").alias("digest"), F.lit(None).cast("long").alias("first"))
    known = repeats(pages, id_col, html_col, least_bytes).distinct()
    note = known.select("page_id", F.lit(0).alias("kind"), F.lit(None).cast("string").alias("url"), F.lit(None).cast("binary").alias("html"), "digest", "first")
    at = F.col("page_id").asc_nulls_first()
    rows = body.unionByName(note).repartitionByRange(n, at).sortWithinPartitions(at, "kind", "url", F.sha2("html", 256))

    def write(batches):
        part, seq, held, made = TaskContext.get().partitionId(), 0, None, []
        page, notes, told = object(), {}, set()

        def finish():
            nonlocal held, seq
            context, _, path, records, size = held
            context.__exit__(None, None, None)
            made.append((part, seq, path, records, size))
            held, seq = None, seq + 1

        try:
            for batch in batches:
                for i in range(0, batch.num_rows, 256):
                    for r in batch.slice(i, 256).to_pylist():
                        if r["page_id"] != page:
                            page, notes, told = r["page_id"], {}, set()
                        if not r["kind"]:
                            notes[r["digest"]] = r["first"]
                            continue
                        refers = None
                        if notes:
                            digest = hashlib.sha256(r["html"]).hexdigest()
                            refers = notes.get(digest)
                            if refers == page and digest not in told:
                                told.add(digest)
                                refers = None
                        if held is None:
                            path = f"{out}/part-{part:06d}-{seq:05d}.warc.gz"
                            context = files.committed(path)
                            held = [context, context.__enter__(), path, 0, 0]
                        z = zlib.compressobj(6, zlib.DEFLATED, 31)
                        blob = z.compress(record(page, r["url"], r["html"], refers)) + z.flush()
                        held[1].write(blob)
                        held[3], held[4] = held[3] + 1, held[4] + len(blob)
                        if held[4] >= roll_bytes:
                            finish()
            if held:
                finish()
        except BaseException as e:
            if held:
                held[0].__exit__(type(e), e, e.__traceback__)
            raise
        yield pa.RecordBatch.from_pydict({k: pa.array([r[j] for r in made], t) for j, (k, t) in enumerate((("part", pa.int32()), ("seq", pa.int32()), ("path", pa.string()), ("records", pa.int64()), ("bytes", pa.int64())))})

    return materialize(rows.mapInArrow(write, "part int, seq int, path string, records long, bytes long"), "warc-manifest")


def records(stream):
    """(header dict, block) of each record of a decompressed WARC stream."""
    while True:
        line = stream.readline()
        if not line:
            return
        if line.strip() != b"WARC/1.1":
            raise ValueError(f"not a record: {line[:40]!r}")
        head = {}
        while (line := stream.readline()).strip():
            k, _, v = line.decode().partition(":")
            head[k.lower()] = v.strip()
        block = stream.read(int(head["content-length"]))
        if stream.read(4) != b"\r\n\r\n":
            raise ValueError("a record does not end where its length says")
        yield head, block


def read_warc(manifest: DataFrame, with_payload: bool = False) -> DataFrame:
    """page_id, url, payload_bytes, payload_digest, record_type, refers_to (and html) of every record of the archives.

    The digest of a response is recomputed and must equal its header; a revisit carries those of the payload it left out."""
    n = manifest.count()
    spread = manifest.repartition(max(1, min(n, 10_000)), "part", "seq") if n else manifest
    names = {"page_id": pa.int64(), "url": pa.string(), "payload_bytes": pa.int64(), "payload_digest": pa.string(), "record_type": pa.string(), "refers_to": pa.int64()}
    if with_payload:
        names["html"] = pa.string()

    def read(batches):
        for batch in batches:
            for path in batch.column("path").to_pylist():
                rows = []
                with files.open_read(path) as f, GzipFile(fileobj=f) as stream:
                    for head, block in records(stream):
                        digest, html = head["warc-payload-digest"].partition(":")[2], None
                        if head["warc-type"] == "response":
                            payload = block.partition(b"\r\n\r\n")[2]
                            if hashlib.sha256(payload).hexdigest() != digest:
                                raise ValueError(f"digest of {head['warc-record-id']} does not hold")
                            html = payload.decode() if with_payload else None
                        number = lambda k: int(head[k]) if k in head else None  # noqa: B023, E731
                        rows.append((number("x-page-id"), head.get("warc-target-uri"), number("x-payload-length"), digest, head["warc-type"], number("x-refers-to-page"), html))
                        if len(rows) >= 5000:
                            yield pa.RecordBatch.from_pydict({k: pa.array([r[j] for r in rows], t) for j, (k, t) in enumerate(names.items())})
                            rows = []
                yield pa.RecordBatch.from_pydict({k: pa.array([r[j] for r in rows], t) for j, (k, t) in enumerate(names.items())})

    return spread.mapInArrow(read, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long" + (", html string" if with_payload else ""))


def round_trip(pages: DataFrame, out: str | None = None, **opts) -> DataFrame:
    return read_warc(write_warc(pages, out or new_path(pages.sparkSession, "warc"), **opts))


#: DuckDB SQL of what the archives must hold, row by row.
ORACLE = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
d AS (SELECT page_id, strlen(h) AS n, sha256(h) AS digest, min(page_id) OVER (PARTITION BY h) AS first FROM p)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, digest AS payload_digest,
  CASE WHEN n >= {LEAST_BYTES} AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN n >= {LEAST_BYTES} AND page_id <> first THEN first END AS refers_to FROM d"""
