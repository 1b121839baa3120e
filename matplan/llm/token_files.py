"""Token-id files: a concatenated id array with Elias-Fano coded document boundaries.

File: magic; ids (unsigned 16 or 32 bits, little-endian); the Elias-Fano code of the n + 1 boundaries; that of the
document ids; a JSON footer with the places of all parts; its length (8 bytes); magic. A boundary lookup reads one
select sample, a few words of the upper bits and one packed lower part: about 2 + log2(ids / documents) bits a
document instead of 64.
"""

from __future__ import annotations

import json
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import files, pretok
from .common import materialize, new_path, text_or_empty

MAGIC = b"MPTOKID1"
SAMPLE = 256  # ones between select samples
ROLL_IDS = 8_000_000


class EliasFano:
    """A non-decreasing sequence of non-negative integers, with random access."""

    def __init__(self, n: int, low_bits: int, lower: bytes, upper: bytes, samples: bytes):
        self.n, self.low_bits = n, low_bits
        self.lower, self.upper = np.frombuffer(lower, "<u1"), np.frombuffer(upper, "<u1")
        self.samples = np.frombuffer(samples, "<u8")

    @classmethod
    def encode(cls, values) -> "EliasFano":
        v = np.asarray(values, np.uint64)
        n = len(v)
        top = int(v[-1]) if n else 0
        low_bits = max(0, (top // n).bit_length() - 1) if n else 0
        low = np.zeros(0, np.uint8)
        if low_bits and n:
            parts = []
            for i in range(0, n, 1 << 16):  # bounded bit matrix; 2^16 rows keep the packing byte-aligned
                x = v[i : i + (1 << 16)]
                parts.append(np.packbits(((x[:, None] >> np.arange(low_bits, dtype=np.uint64)) & np.uint64(1)).astype(np.uint8).ravel(), bitorder="little"))
            low = np.concatenate(parts)
        ones = (v >> np.uint64(low_bits)).astype(np.int64) + np.arange(n)
        bits = np.zeros((int(ones[-1]) + 1 if n else 0), np.uint8)
        bits[ones] = 1
        return cls(n, low_bits, low.tobytes(), np.packbits(bits, bitorder="little").tobytes(), ones[::SAMPLE].astype("<u8").tobytes())

    def _low(self, i: int) -> int:
        if not self.low_bits:
            return 0
        first = i * self.low_bits
        word = int.from_bytes(self.lower[first // 8 : (first + self.low_bits) // 8 + 1].tobytes(), "little")
        return (word >> (first % 8)) & ((1 << self.low_bits) - 1)

    def select(self, i: int) -> int:
        """Place of the i-th one of the upper bits, from the sample before it."""
        place, left = int(self.samples[i // SAMPLE]), i % SAMPLE
        if not left:
            return place
        byte = place // 8
        left += int(np.bitwise_count(self.upper[byte] & ((1 << place % 8) - 1)))  # ones of this byte before the sample
        while True:
            counts = np.cumsum(np.bitwise_count(self.upper[byte : byte + 128]), dtype=np.int64)
            k = int(np.searchsorted(counts, left + 1))
            if k < len(counts):
                left -= int(counts[k - 1]) if k else 0
                inside = np.flatnonzero(np.unpackbits(self.upper[byte + k : byte + k + 1], bitorder="little"))
                return (byte + k) * 8 + int(inside[left])
            left -= int(counts[-1])
            byte += 128

    def __getitem__(self, i: int) -> int:
        if not 0 <= i < self.n:
            raise IndexError(i)
        return ((self.select(i) - i) << self.low_bits) | self._low(i)

    def all(self) -> np.ndarray:
        ones = np.flatnonzero(np.unpackbits(self.upper, bitorder="little"))[: self.n]
        out = (ones - np.arange(self.n)).astype(np.uint64) << np.uint64(self.low_bits)
        for i in range(0, self.n if self.low_bits else 0, 1 << 16):
            m = min(1 << 16, self.n - i)
            bits = np.unpackbits(self.lower[i * self.low_bits // 8 :][: (m * self.low_bits + 7) // 8], bitorder="little")[: m * self.low_bits].reshape(m, self.low_bits)
            out[i : i + m] |= (bits.astype(np.uint64) << np.arange(self.low_bits, dtype=np.uint64)).sum(axis=1, dtype=np.uint64)
        return out

    def nbytes(self) -> int:
        return self.lower.nbytes + self.upper.nbytes + self.samples.nbytes


class FileWriter:
    """Appends documents in ascending id order (null ids first) to one file."""

    def __init__(self, out, width: int):
        self.out, self.width, self.at, self.ends, self.ids, self.nulls = out, width, len(MAGIC), [0], [], 0
        out.write(MAGIC)

    def add(self, doc_id: int | None, ids: bytes) -> None:
        self.out.write(ids)
        self.at += len(ids)
        self.ends.append(self.ends[-1] + len(ids) // self.width)
        if doc_id is None:
            self.nulls += 1
        else:
            self.ids.append(doc_id)

    def close(self) -> None:
        least = self.ids[0] if self.ids else 0
        footer = {"width": self.width, "docs": len(self.ends) - 1, "ids": self.ends[-1], "nulls": self.nulls, "least": least}
        for name, values in (("ends", self.ends), ("doc_ids", [i - least for i in self.ids])):
            ef = EliasFano.encode(values)
            footer[name] = [ef.n, ef.low_bits]
            for part in (ef.lower, ef.upper, ef.samples):
                footer[name] += [self.at, part.nbytes]
                self.out.write(part.tobytes())
                self.at += part.nbytes
        blob = json.dumps(footer).encode()
        self.out.write(blob + struct.pack("<Q", len(blob)) + MAGIC)


class FileReader:
    def __init__(self, source):
        """`source`: a seekable binary file."""
        self.f = source
        source.seek(0, 2)
        size = source.tell()
        tail = self._read(size - 16, 16)
        if tail[8:] != MAGIC or self._read(0, 8) != MAGIC:
            raise ValueError("not a token-id file, or a truncated one")
        n = struct.unpack("<Q", tail[:8])[0]
        self.meta = json.loads(self._read(size - 16 - n, n))
        self.ends, self.ids = (self._elias_fano(self.meta[k]) for k in ("ends", "doc_ids"))

    def _read(self, at: int, n: int) -> bytes:
        self.f.seek(at)
        return self.f.read(n)

    def _elias_fano(self, m: list[int]) -> EliasFano:
        return EliasFano(m[0], m[1], *(self._read(m[k], m[k + 1]) for k in (2, 4, 6)))

    def __len__(self) -> int:
        return self.meta["docs"]

    def doc_id(self, i: int) -> int | None:
        return None if i < self.meta["nulls"] else self.ids[i - self.meta["nulls"]] + self.meta["least"]

    def tokens(self, i: int) -> np.ndarray:
        """Ids of the i-th document, by two boundary lookups and one ranged read."""
        return self._slice(self.ends[i], self.ends[i + 1])

    def _slice(self, a: int, b: int) -> np.ndarray:
        w = self.meta["width"]
        return np.frombuffer(self._read(len(MAGIC) + a * w, (b - a) * w), f"<u{w}")

    def documents(self, ids_at_once: int = 2_000_000):
        """(doc_id, start in this file, ids) of all documents, reading a bounded piece at a time."""
        ends, known = self.ends.all().astype(np.int64), self.ids.all().astype(np.int64) + self.meta["least"]
        nulls, i = self.meta["nulls"], 0
        while i < len(self):
            j = max(i + 1, int(np.searchsorted(ends, ends[i] + ids_at_once, "right")) - 1)
            piece = self._slice(int(ends[i]), int(ends[j]))
            for k in range(i, j):
                yield None if k < nulls else int(known[k - nulls]), int(ends[k]), piece[ends[k] - ends[i] : ends[k + 1] - ends[i]]
            i = j


def write_token_files(docs: DataFrame, tokenizer: str, out: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0, roll_ids: int = ROLL_IDS, partitions: int | None = None) -> DataFrame:
    """Encode every text and write the files; returns the manifest (part, seq, path, docs, ids), written once.

    Rows are range-partitioned by id (ties spread by text hash) and sorted, so files in (part, seq) order hold the
    documents in ascending id order. Null text is empty; a document of no ids still has its end id."""
    spark = docs.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    rows = rows.withColumn("tie", F.xxhash64("text")).repartitionByRange(n, F.col("doc_id").asc_nulls_first(), "tie").sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "tie").drop("tie")

    def write(batches):
        tok, cache = pretok.kept(tokenizer, pretok.UnitCache)
        width = pretok.id_width(tok)
        end, part, seq, held = end_id.to_bytes(width, "little"), TaskContext.get().partitionId(), 0, None
        rows = []

        def finish():
            nonlocal held, seq
            context, writer, path = held
            writer.close()
            context.__exit__(None, None, None)
            rows.append((part, seq, path, len(writer.ends) - 1, writer.ends[-1]))
            held, seq = None, seq + 1

        try:
            for batch in batches:
                for i in range(0, batch.num_rows, 256):
                    piece = batch.slice(i, 256)
                    texts = piece.column("text").to_pylist()
                    for doc_id, text in zip(piece.column("doc_id").to_pylist(), texts):
                        units = pretok.spaced_units(text)
                        ids = cache.whole(text) if units is None else cache.joined(units)
                        if held is None:
                            path = f"{out}/part-{part:06d}-{seq:05d}.tok"
                            context = files.committed(path)
                            held = (context, FileWriter(context.__enter__(), width), path)
                        held[1].add(doc_id, ids + end)
                        if held[1].ends[-1] >= roll_ids:
                            finish()
            if held:
                finish()
        except BaseException as e:
            if held:
                held[0].__exit__(type(e), e, e.__traceback__)
            raise
        yield pa.RecordBatch.from_pydict({k: pa.array([r[j] for r in rows], t) for j, (k, t) in enumerate((("part", pa.int32()), ("seq", pa.int32()), ("path", pa.string()), ("docs", pa.int64()), ("ids", pa.int64())))})

    return materialize(rows.mapInArrow(write, "part int, seq int, path string, docs long, ids long"), "token-manifest")


def read_token_files(manifest: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the files of a manifest, a bounded piece of one at a time."""
    order = Window.orderBy("part", "seq").rowsBetween(Window.unboundedPreceding, -1)  # a row per file, never documents
    at = manifest.withColumn("before", F.coalesce(F.sum("ids").over(order), F.lit(0)))
    n = manifest.count()
    spread = at.repartition(max(1, min(n, 10_000)), "part", "seq") if n else at

    def rows(got):
        return pa.RecordBatch.from_pydict({k: pa.array([x[j] for x in got], pa.int64()) for j, k in enumerate(("doc_id", "start", "n_tokens", "ids_crc32"))})

    def read(batches):
        got = []
        for batch in batches:
            for r in batch.to_pylist():
                with files.open_read(r["path"]) as f:
                    for d, s, ids in FileReader(f).documents():
                        got.append((d, r["before"] + s, len(ids), zlib.crc32(ids if ids.dtype == np.uint32 else ids.astype("<u4"))))
                        if len(got) == 50_000:
                            yield rows(got)
                            got = []
        yield rows(got)

    return spread.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def tokenize_round_trip(docs: DataFrame, tokenizer: str | None = None, out: str | None = None, **opts) -> DataFrame:
    """Write the token files of `docs` (below the shared folder unless `out` is given) and read them back."""
    out = out or new_path(docs.sparkSession, "tokens")
    return read_token_files(write_token_files(docs, tokenizer or pretok.default_path("byte_bpe_50k.json"), out, **opts))


def open_files(spark: SparkSession, manifest: DataFrame) -> list[str]:
    """Paths in order, for random access outside Spark."""
    return [r.path for r in manifest.orderBy("part", "seq").select("path").toLocalIterator()]
