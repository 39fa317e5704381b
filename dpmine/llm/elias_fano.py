"""Token files with Elias-Fano coded document boundaries.

A shard file is: a fixed header, an Elias-Fano code of the document starts, one of
the sorted document ids, then one flat array of token ids (2 bytes an id if they
fit, else 4). An Elias-Fano code splits each value of a rising sequence into low
bits, stored as they are, and a high part, stored as a unary-coded gap: about
2 + log2(universe / n) bits a value in place of a 64-bit table. ``select`` finds a
value through a directory with the position of every 256th set bit.

Writers sort by id range, so shard order is id order; only the manifest table,
written through Spark's commit, says which files count, so files of lost or
repeated tasks are never read.

Defined results: a null text is empty (it still gets its end id); rows with null id
come first; equal ids keep both rows, ordered by text; an empty table gives no
shard; other columns are ignored.
"""

from __future__ import annotations

import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import dealt, new_dir, open_fs, put_file, text_or_empty, written
from .tokens import encoder, slices

MAGIC = b"EFTK0001"
HEADER = struct.Struct("<8sQQQqQQQ")  # magic, documents, ids, null ids, least id, bytes an id, bytes of either code
CODE = struct.Struct("<QQQQQ")  # values, low bits, bytes of low part, of high part, of directory
EVERY = 256
SHARD_BYTES = 64 << 20
SLICE_CHARS = 8_000_000  # texts that are encoded at once: more share their pieces, but take more memory


class EliasFano:
    def __init__(self, n: int, low_bits: int, low: bytes, high: bytes, directory: bytes):
        self.n, self.low_bits = n, low_bits
        self.low, self.high, self.directory = low, np.frombuffer(high, np.uint8), np.frombuffer(directory, "<u8")

    @classmethod
    def of(cls, values: np.ndarray) -> EliasFano:
        """values: rising, not negative."""
        values = np.asarray(values, np.uint64)
        n = len(values)
        if not n:
            return cls(0, 0, b"", b"", b"")
        low_bits = max(0, (int(values[-1]) // n).bit_length() - 1) if values[-1] else 0
        bits = (values[:, None] >> np.arange(low_bits, dtype=np.uint64)) & np.uint64(1)
        low = np.packbits(bits.astype(np.uint8).ravel(), bitorder="little").tobytes()
        ones = (values >> np.uint64(low_bits)).astype(np.int64) + np.arange(n)
        high = np.zeros(int(ones[-1]) + 1, np.uint8)
        high[ones] = 1
        return cls(n, low_bits, low, np.packbits(high, bitorder="little").tobytes(), ones[::EVERY].astype("<u8").tobytes())

    def _low(self, i: int) -> int:
        at, span = i * self.low_bits, self.low_bits
        first = at >> 3
        word = int.from_bytes(self.low[first : (at + span + 7) >> 3], "little")
        return (word >> (at & 7)) & ((1 << span) - 1)

    def select(self, i: int) -> int:
        """The i-th value, in constant expected time."""
        if not 0 <= i < self.n:
            raise IndexError(i)
        at, left = int(self.directory[i // EVERY]), i % EVERY
        byte, mask = at >> 3, 0xFF << (at & 7) & 0xFF
        while left >= (ones := (int(self.high[byte]) & mask).bit_count()):
            left -= ones
            byte, mask = byte + 1, 0xFF
        word = int(self.high[byte]) & mask
        for _ in range(left):
            word &= word - 1
        position = (byte << 3) + (word & -word).bit_length() - 1
        return ((position - i) << self.low_bits) | self._low(i)

    def select_range(self, low: int, high: int) -> np.ndarray:
        """The values from the low-th up to, not including, the high-th: the directory says where in the high part they begin and end, and only that stretch is read."""
        if not 0 <= low <= high <= self.n:
            raise IndexError((low, high))
        if low == high:
            return np.zeros(0, np.uint64)
        first, last = low // EVERY, (high - 1) // EVERY + 1
        at, end = int(self.directory[first]), int(self.directory[last]) if last < len(self.directory) else 8 * len(self.high)
        bits = np.unpackbits(self.high[at >> 3 : (end + 7) >> 3], bitorder="little")[at & 7 :]
        ones = np.flatnonzero(bits)[low - first * EVERY : high - first * EVERY] + at
        out = (ones - np.arange(low, high)).astype(np.uint64) << np.uint64(self.low_bits)
        if self.low_bits:
            begin, stop = low * self.low_bits, high * self.low_bits
            bits = np.unpackbits(np.frombuffer(self.low[begin >> 3 : (stop + 7) >> 3], np.uint8), bitorder="little")[begin & 7 :][: stop - begin].reshape(high - low, -1)
            for k in range(self.low_bits):
                out |= bits[:, k].astype(np.uint64) << np.uint64(k)
        return out

    def values(self) -> np.ndarray:
        return self.select_range(0, self.n)

    def dump(self) -> bytes:
        high, directory = self.high.tobytes(), self.directory.tobytes()
        return CODE.pack(self.n, self.low_bits, len(self.low), len(high), len(directory)) + self.low + high + directory

    @classmethod
    def load(cls, data: bytes) -> EliasFano:
        n, low_bits, a, b, c = CODE.unpack_from(data)
        at = CODE.size
        return cls(n, low_bits, bytes(data[at : at + a]), bytes(data[at + a : at + a + b]), bytes(data[at + a + b : at + a + b + c]))


def shard_bytes(doc_ids: list, documents: list[bytes]):
    """The parts of a shard file. doc_ids: sorted, nulls first; documents: ids as unsigned 32-bit integers."""
    lengths = np.fromiter(map(len, documents), np.int64, len(documents)) // 4
    ids = np.frombuffer(b"".join(documents), "<u4")
    width = 2 if not len(ids) or ids.max() < 1 << 16 else 4
    known = [x for x in doc_ids if x is not None]
    least = known[0] if known else 0
    starts = EliasFano.of(np.cumsum(lengths) - lengths).dump()
    keys = EliasFano.of(np.asarray([x - least for x in known], np.uint64)).dump()
    yield HEADER.pack(MAGIC, len(doc_ids), len(ids), len(doc_ids) - len(known), least, width, len(starts), len(keys))
    yield starts
    yield keys
    yield ids.astype(f"<u{width}").tobytes()


class Shard:
    """Random access to a shard's documents: the codes are read, ids only as asked for."""

    def __init__(self, f):
        self.f = f
        magic, self.n_docs, self.n_ids, self.nulls, self.least, self.width, a, b = HEADER.unpack(f.read(HEADER.size))
        if magic != MAGIC:
            raise ValueError("not a shard of this format")
        self.starts, self.keys = EliasFano.load(f.read(a)), EliasFano.load(f.read(b))
        self.base = HEADER.size + a + b

    def doc_id(self, k: int) -> int | None:
        return None if k < self.nulls else self.keys.select(k - self.nulls) + self.least

    def span(self, k: int) -> tuple[int, int]:
        return self.starts.select(k), self.starts.select(k + 1) if k + 1 < self.n_docs else self.n_ids

    def spans(self, low: int, high: int) -> np.ndarray:
        """Starts of the documents from low up to high, and the last one's end."""
        if high < self.n_docs:
            return self.starts.select_range(low, high + 1).astype(np.int64)
        return np.append(self.starts.select_range(low, high).astype(np.int64), self.n_ids)

    def doc_ids(self, low: int, high: int) -> list[int | None]:
        known = self.keys.select_range(max(low - self.nulls, 0), max(high - self.nulls, 0))
        return [None] * (high - low - len(known)) + [int(x) + self.least for x in known]

    def ids(self, start: int, end: int) -> np.ndarray:
        self.f.seek(self.base + start * self.width)
        return np.frombuffer(self.f.read((end - start) * self.width), f"<u{self.width}")


def write_shards(docs: DataFrame, path: str, cut: str | None, end_id: int, id_column: str = "doc_id", text_column: str = "text", most_bytes: int = SHARD_BYTES) -> DataFrame:
    """Encode and write; returns the manifest (part, piece, path, n_docs, n_ids), in id order by (part, piece)."""
    root = new_dir(docs.sparkSession, "token-shards")
    schema = pa.schema([("part", pa.int64()), ("piece", pa.int64()), ("path", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64())])

    def write(batches):
        from pyspark import TaskContext

        enc, part, end = encoder(path, cut), TaskContext.get().partitionId(), np.asarray([end_id], "<u4").tobytes()
        keys, held, n, piece = [], [], 0, 0

        def flush():
            name = f"{root}/shard-{part:07d}-{piece:05d}-{uuid.uuid4().hex}.eft"
            put_file(name, shard_bytes(keys, held))
            return pa.RecordBatch.from_pylist([{"part": part, "piece": piece, "path": name, "n_docs": len(keys), "n_ids": n // 4}], schema)

        for batch in batches:
            own = batch.column(0).to_pylist()
            for at, texts in slices(batch.column(1).to_pylist(), SLICE_CHARS):
                for key, ids in zip(own[at : at + len(texts)], enc.encode_many(texts)):
                    keys.append(key)
                    held.append(ids + end)
                    n += len(ids) + 4
                    if n >= most_bytes:
                        yield flush()
                        keys, held, n, piece = [], [], 0, piece + 1
        if keys:
            yield flush()

    rows = docs.select(F.col(id_column).cast("long").alias("k"), text_or_empty(text_column).alias("t"))
    ordered = rows.repartitionByRange(F.col("k").asc_nulls_first()).sortWithinPartitions(F.col("k").asc_nulls_first(), "t")
    return written(ordered.mapInArrow(write, "part long, piece long, path string, n_docs long, n_ids long"), "shard-manifest")


def read_shards(manifest: DataFrame, id_column: str = "doc_id") -> DataFrame:
    """(id, start, n_tokens, ids_crc32) of each document, read back from the files; start counts all ids of earlier shards, too."""
    order = Window.orderBy("part", "piece").rowsBetween(Window.unboundedPreceding, -1)
    placed = manifest.select("path", F.coalesce(F.sum("n_ids").over(order), F.lit(0).cast("long")).alias("base"))

    def read(batches):
        for batch in batches:
            for path, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                store, name = open_fs(path)
                with store.open_input_file(name) as f:
                    shard = Shard(f)
                    for low in range(0, shard.n_docs, 4 * EVERY):
                        high = min(low + 4 * EVERY, shard.n_docs)
                        starts = shard.spans(low, high)
                        ids, cuts = shard.ids(int(starts[0]), int(starts[-1])).astype("<u4"), (starts - starts[0]).tolist()
                        crc = [zlib.crc32(ids[a:b]) for a, b in zip(cuts, cuts[1:])]
                        yield pa.RecordBatch.from_pydict({
                            id_column: pa.array(shard.doc_ids(low, high), pa.int64()), "start": pa.array(starts[:-1] + base), "n_tokens": pa.array(np.diff(starts)), "ids_crc32": pa.array(crc, pa.int64()),
                        })

    return dealt(placed, manifest.count()).mapInArrow(read, f"{id_column} long, start long, n_tokens long, ids_crc32 long")
