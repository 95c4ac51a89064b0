"""Operator 1: token ids in sorted-string-table shards.

A shard is one immutable file, sorted by document key:

    magic | block ... | index | filter | footer

A key is the identifier as 8 big-endian bytes with the sign bit flipped, so
byte order is numeric order; a null identifier is the empty key and comes
first. An entry of a block is varint(bytes shared with the key before),
varint(further key bytes), varint(value bytes), those key bytes, the value;
every RESTART entries a key is written whole, and the block ends with the
offsets of these entries, for binary search. Blocks are compressed by Zstandard
and carry a CRC. The index has one row for each block (first key, offset,
length, CRC, entries, bytes before compression);
the filter is a Bloom filter over all keys; the footer has fixed size.

Inputs: nulls and empty texts have only the end id. Rows that repeat an
identifier are all kept, next to each other. An empty table gives no shard.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from bisect import bisect_right
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common
from .tokens import ENCODED_BYTES, encode_texts, id_bytes

MAGIC = b"SKGSST01"
FOOTER = struct.Struct("<QQQQQQBQ8s")  # index at, index bytes, filter at, filter bytes, entries, ids, id bytes, blocks, magic
RESTART = 16
BLOCK_BYTES = 256 << 10
BLOOM_BITS, BLOOM_HASHES = 10, 7
_CODEC = pa.Codec("zstd", compression_level=1)
MANIFEST = "shard int, path string, n_docs long, n_ids long, first_id long, last_id long, n_bytes long"


def key_of(doc_id: int | None) -> bytes:
    return b"" if doc_id is None else struct.pack(">Q", (doc_id + (1 << 63)) & (1 << 64) - 1)


def id_of(key: bytes) -> int | None:
    return None if not key else struct.unpack(">Q", key)[0] - (1 << 63)


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _read_varint(data: bytes, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[at]
        at += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, at
        shift += 7


def _bloom_places(key: bytes, bits: int) -> list[int]:
    h = xxhash.xxh3_128_intdigest(key)
    a, b = h & (1 << 64) - 1, h >> 64 | 1
    return [(a + i * b) % bits for i in range(BLOOM_HASHES)]


class ShardWriter:
    """Writes one shard to a binary file object; entries must come in key order."""

    def __init__(self, out, id_bytes: int = 2, block_bytes: int = BLOCK_BYTES) -> None:
        self.out, self.id_bytes, self.block_bytes = out, id_bytes, block_bytes
        self.at = self.n_ids = self.n_docs = 0
        self.keys: list[bytes] = []
        self.index: list[bytes] = []
        self.last = b""
        self._clear()
        self._write(MAGIC)

    def _clear(self) -> None:
        self.block, self.starts, self.in_block, self.first, self.size = [], [], 0, b"", 0

    def _write(self, data: bytes) -> None:
        self.out.write(data)
        self.at += len(data)

    def add(self, key: bytes, value: bytes) -> None:
        if key < self.last:
            raise ValueError("keys must ascend")
        shared = 0
        if self.in_block % RESTART == 0:
            self.starts.append(self.size)
        else:
            while shared < min(len(key), len(self.last)) and key[shared] == self.last[shared]:
                shared += 1
        if not self.in_block:
            self.first = key
        entry = _varint(shared) + _varint(len(key) - shared) + _varint(len(value)) + key[shared:]
        self.block += [entry, value]
        self.size += len(entry) + len(value)
        self.in_block += 1
        self.n_docs += 1
        self.n_ids += len(value) // self.id_bytes
        if not self.keys or key != self.last:
            self.keys.append(key)
        self.last = key
        if self.size >= self.block_bytes:
            self._flush()

    def _flush(self) -> None:
        if not self.in_block:
            return
        raw = b"".join(self.block) + struct.pack(f"<{len(self.starts)}I", *self.starts) + struct.pack("<I", len(self.starts))
        packed = _CODEC.compress(raw, asbytes=True)
        self.index.append(_varint(len(self.first)) + self.first + struct.pack("<QIIII", self.at, len(packed), zlib.crc32(packed), self.in_block, len(raw)))
        self._write(packed)
        self._clear()

    def close(self) -> None:
        self._flush()
        index_at, index = self.at, b"".join(self.index)
        self._write(index)
        bits = max(64, BLOOM_BITS * len(self.keys))
        places = np.zeros(bits + -bits % 8, dtype=bool)
        for key in self.keys:
            places[_bloom_places(key, bits)] = True
        bloom_at, bloom = self.at, struct.pack("<Q", bits) + np.packbits(places, bitorder="little").tobytes()
        self._write(bloom)
        self._write(FOOTER.pack(index_at, len(index), bloom_at, len(bloom), self.n_docs, self.n_ids, self.id_bytes, len(self.index), MAGIC))


class ShardReader:
    """Reads a shard from a seekable binary file object."""

    def __init__(self, file, size: int) -> None:
        self.file = file
        foot = self._read(size - FOOTER.size, FOOTER.size)
        index_at, index_len, bloom_at, bloom_len, self.n_docs, self.n_ids, self.id_bytes, n_blocks, magic = FOOTER.unpack(foot)
        if magic != MAGIC or self._read(0, len(MAGIC)) != MAGIC:
            raise ValueError("not a shard")
        raw, at = self._read(index_at, index_len), 0
        self.blocks: list[tuple[bytes, int, int, int, int, int]] = []
        for _ in range(n_blocks):
            n, at = _read_varint(raw, at)
            self.blocks.append((raw[at : at + n], *struct.unpack_from("<QIIII", raw, at + n)))
            at += n + 24
        self._bloom_at, self._bloom_len, self._bloom = bloom_at, bloom_len, b""

    def _read(self, at: int, n: int) -> bytes:
        self.file.seek(at)
        data = self.file.read(n)
        if len(data) != n:
            raise ValueError("the shard ends early")
        return data

    def _block(self, k: int) -> tuple[bytes, list[int], int]:
        _, at, n, crc, entries, size = self.blocks[k]
        packed = self._read(at, n)
        if zlib.crc32(packed) != crc:
            raise ValueError("a block is damaged")
        raw = _CODEC.decompress(packed, size, asbytes=True)
        n_starts = struct.unpack_from("<I", raw, len(raw) - 4)[0]
        return raw, list(struct.unpack_from(f"<{n_starts}I", raw, len(raw) - 4 - 4 * n_starts)), entries

    @staticmethod
    def _entry(raw: bytes, at: int, last: bytes) -> tuple[bytes, int, int]:
        shared, at = _read_varint(raw, at)
        more, at = _read_varint(raw, at)
        n, at = _read_varint(raw, at)
        return last[:shared] + raw[at : at + more], at + more, n

    def __iter__(self) -> Iterator[tuple[bytes, bytes]]:
        for k in range(len(self.blocks)):
            raw, _, entries = self._block(k)
            at, last = 0, b""
            for _ in range(entries):
                last, at, n = self._entry(raw, at, last)
                yield last, raw[at : at + n]
                at += n

    def may_hold(self, key: bytes) -> bool:
        if not self._bloom:
            self._bloom = self._read(self._bloom_at, self._bloom_len)
        bits = struct.unpack_from("<Q", self._bloom)[0]
        return all(self._bloom[8 + p // 8] >> p % 8 & 1 for p in _bloom_places(key, bits))

    def get(self, key: bytes) -> list[bytes]:
        """The values of a key: filter, then binary search over blocks and restarts."""
        if not self.blocks or not self.may_hold(key):
            return []
        firsts = [b[0] for b in self.blocks]
        k = max(0, bisect_right(firsts, key) - 1)
        while k and firsts[k] == key:
            k -= 1  # a run of equal keys may begin in the block before
        found: list[bytes] = []
        while k < len(self.blocks) and self.blocks[k][0] <= key:
            raw, starts, entries = self._block(k)
            lo, hi = 0, len(starts) - 1
            while lo < hi:
                mid = (lo + hi + 1) // 2
                if self._entry(raw, starts[mid], b"")[0] < key:
                    lo = mid
                else:
                    hi = mid - 1
            at, last = starts[lo], b""
            for _ in range(lo * RESTART, entries):
                last, at, n = self._entry(raw, at, last)
                if last > key:
                    return found
                if last == key:
                    found.append(raw[at : at + n])
                at += n
            k += 1
        return found


def open_shard(uri: str) -> ShardReader:
    fs, path = common.file_system(uri)
    return ShardReader(fs.open_input_file(path), fs.get_file_info(path).size)


def _write_shard(folder: str, rows: Iterable[tuple[int | None, bytes]], id_bytes: int) -> Iterator[tuple]:
    """One shard from sorted rows. It gets its final name only when whole, so a lost or repeated task leaves nothing behind that a manifest names."""
    from pyspark import TaskContext

    rows = iter(rows)
    first = next(rows, None)
    if first is None:
        return
    shard = TaskContext.get().partitionId()
    fs, base = common.file_system(folder)
    fs.create_dir(base, recursive=True)
    name = f"shard-{shard:06d}-{uuid.uuid4().hex[:8]}.sst"
    with fs.open_output_stream(f"{base}/_{name}") as out:
        w = ShardWriter(out, id_bytes)
        last_id = first[0]
        w.add(key_of(first[0]), first[1])
        for last_id, value in rows:
            w.add(key_of(last_id), value)
        w.close()
    fs.move(f"{base}/_{name}", f"{base}/{name}")
    yield shard, f"{folder}/{name}", w.n_docs, w.n_ids, first[0], last_id, w.at


def write_token_shards(docs: DataFrame, tokenizer_path: str, folder: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0) -> DataFrame:
    """Encode every text, append end_id, and write shards in ascending id order.

    Returns the manifest: one row for each shard, in order, with base, the
    number of ids in the shards before it.
    """
    spark = docs.sparkSession
    common.prepare(spark, ENCODED_BYTES)
    schema = pa.schema([("shard", pa.int32()), ("path", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64()), ("first_id", pa.int64()), ("last_id", pa.int64()), ("n_bytes", pa.int64())])

    def write(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows():
            for b in common.tidied(parts, "tokens"):
                for doc_id, ids in zip(b.column(0).to_pylist(), encode_texts(tokenizer_path, b.column(1))):
                    yield doc_id, ids + end

        width = id_bytes(tokenizer_path)
        end = int(end_id).to_bytes(width, "little")
        yield from common.batches(_write_shard(folder, rows(), width), schema)

    ordered = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).repartitionByRange("id").sortWithinPartitions("id")
    manifest = common.stored(ordered.mapInArrow(write, MANIFEST), "shards")
    before = Window.orderBy(F.col("first_id").asc_nulls_first(), "last_id", "shard").rowsBetween(Window.unboundedPreceding, -1)
    return manifest.withColumn("base", F.coalesce(F.sum("n_ids").over(before), F.lit(0).cast("long")))


def read_token_shards(manifest: DataFrame, parts: int | None = None) -> DataFrame:
    """The documents of a manifest's shards: doc_id, start, n_tokens, ids (little-endian 32-bit)."""
    schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids", pa.binary())])

    def read(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows():
            for b in bs:
                for path, base in zip(*(b.column(c).to_pylist() for c in ("path", "base"))):
                    at = base
                    shard = open_shard(path)
                    for key, value in shard:
                        ids = np.frombuffer(value, dtype=f"<u{shard.id_bytes}").astype("<u4")
                        yield id_of(key), at, len(ids), ids.tobytes()
                        at += len(ids)

        yield from common.batches(rows(), schema, 500)

    parts = parts or int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return manifest.select("path", "base").repartition(parts, "path").mapInArrow(read, "doc_id long, start long, n_tokens long, ids binary")


def lookup(manifest: DataFrame, doc_id: int | None) -> list[np.ndarray]:
    """The ids of one document, by way of the shards whose key range holds it."""
    low = F.col("first_id").isNull() if doc_id is None else F.col("first_id").isNull() | (F.col("first_id") <= doc_id)
    high = F.lit(True) if doc_id is None else F.col("last_id") >= doc_id
    out = []
    for row in manifest.where(low & high).select("path").toLocalIterator():
        shard = open_shard(row.path)
        out += [np.frombuffer(v, dtype=f"<u{shard.id_bytes}") for v in shard.get(key_of(doc_id))]
    return out
