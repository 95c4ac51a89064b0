"""Operator 5: repeated passages, by a count-min prefilter and exact grouping.

A window is WINDOW words in a row of one document. The first pass counts window
hashes in a count-min sketch: each partition sends the cells that it touched
once and more than once, cells are merged by segment, and what is kept of the
merged sketch is one bit a cell, whether its count is 2 or more. A window that
occurs twice has such a bit in every row of the sketch, so none is lost; the
sketch errs only by keeping some that occur once.

The second pass takes the windows that the sketch keeps and groups them exactly
by 96-bit hashes, to find the least document of each. A batch of documents
settles its own repeats first and sends one entry for each window, so a passage
that a third of all documents share comes as one entry a batch. A word is
removed where a window that covers it also starts in a lesser document.

The sketch has two rows of CELLS cells a window, up to MAX_CELLS in all (128 MB
of bits); with more windows than that it keeps more of them, up to all, and the
result stays exact.

Marks of removed words belong to an identifier and a text, by a key that hashes
both, so rows of one identifier with different texts, or of none, keep apart.

Inputs: a null text has no words; a null identifier counts as greater than all
others and as equal to other nulls, so rows without one lose what rows with one
have, and nothing to each other; rows of one identifier never lose words to
each other; empty tables give empty ones.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
import zlib
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

WINDOW = 13
DEPTH = 2
MAX_CELLS = 1 << 30
CELLS = 2.5
SEGMENT = 1 << 22
#: Cells that a partition holds before it sends them.
HELD = 3_000_000
#: Bytes of text that are split into words at once.
SPLIT_BYTES = 1 << 20
#: Bytes of text whose own repeats are settled before anything is sent.
SETTLED_BYTES = 8 << 20
#: Windows of which a bucket of the exact pass holds the kept ones.
BUCKET_WINDOWS = 4_000_000
#: Ranges of removed words that are broadcast to the documents; more are joined by a shuffle.
BROADCAST_BYTES = 32 << 20
_NULL_ID = (1 << 63) - 1
_M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def words_of(text: bytes | None) -> list[bytes]:
    return text.split() if text else []


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def windows(texts: list[bytes | None], width: int = WINDOW) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of the texts' windows, in order: two hashes, the text's place in the list, the first word's place in the text."""
    return tuple(np.concatenate(x) for x in zip(*([*_in_parts(texts, width)] or [_windows([], width)])))


def _in_parts(texts: list[bytes | None], width: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """The same for some of the texts after the other, so that little is held at once."""
    lo = size = 0
    for hi, text in enumerate(texts, 1):
        size += len(text or b"")
        if size >= SPLIT_BYTES or hi == len(texts):
            h1, h2, owner, at = _windows(texts[lo:hi], width)
            yield h1, h2, owner + lo, at
            lo, size = hi, 0


def _windows(texts: list[bytes | None], width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    split = [words_of(t) for t in texts]
    sizes = np.array([len(w) for w in split], dtype=np.int64)
    n = int(sizes.sum())
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, chain.from_iterable(split)), dtype=np.uint64, count=n)
    k = n - width + 1
    if k < 1:
        none = np.empty(0, dtype=np.int64)
        return none.view(np.uint64), none.view(np.uint64), none, none
    owner = np.repeat(np.arange(len(split)), sizes)
    at = np.arange(n) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    a, b = np.zeros(k, dtype=np.uint64), np.zeros(k, dtype=np.uint64)
    for i in range(width):
        a *= _M1
        a += h[i : i + k]
        b *= _M2
        b += h[i : i + k]
    whole = owner[:k] == owner[width - 1 :]
    return _mix(a[whole]), _mix(b[whole]), owner[:k][whole], at[:k][whole]


def cells(h1: np.ndarray, h2: np.ndarray, n_cells: int) -> list[np.ndarray]:
    """The cell of each window in each row of the sketch."""
    high = np.uint64(32)
    return [((_mix(h1 + h2 * np.uint64(2 * r + 1)) >> high) * np.uint64(n_cells) >> high).astype(np.uint32) for r in range(DEPTH)]


def pack_ascending(x: np.ndarray) -> bytes:
    """Ascending numbers as gaps of a byte each; 255 stands for so many more to come."""
    if not len(x):
        return b""
    gaps = np.diff(x.astype(np.int64), prepend=0)
    out = np.full(len(x) + int((gaps // 255).sum()), 255, dtype=np.uint8)
    out[np.cumsum(gaps // 255 + 1) - 1] = gaps % 255
    return out.tobytes()


def unpack_ascending(data: bytes) -> np.ndarray:
    raw = np.frombuffer(data, dtype=np.uint8)
    return np.cumsum(raw, dtype=np.int64)[raw != 255]


def sketch(docs: DataFrame, n_windows: int, width: int = WINDOW) -> tuple[int, np.ndarray]:
    """Cells in a row, and for each row which cells count 2 or more."""
    per_row = max(1, round(min(CELLS * n_windows, MAX_CELLS // DEPTH) / SEGMENT))
    span = SEGMENT if n_windows * CELLS > SEGMENT // 2 else 1 << 16
    n_cells = per_row * span
    schema = pa.schema([("segment", pa.int32()), ("once", pa.binary()), ("more", pa.binary())])

    def count(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []

        def send() -> Iterator[tuple]:
            for r in range(DEPTH):
                found = np.sort(np.concatenate([x[r] for x in held]))
                new = np.concatenate(([True], found[1:] != found[:-1]))
                once, more = found[new], np.unique(found[1:][~new[1:]])
                cuts = np.arange(per_row + 1) * span
                e1, e2 = np.searchsorted(once, cuts), np.searchsorted(more, cuts)
                for s in range(per_row):
                    if e1[s + 1] > e1[s]:
                        yield r * per_row + s, pack_ascending(once[e1[s] : e1[s + 1]].astype(np.int64) - s * span), pack_ascending(more[e2[s] : e2[s + 1]].astype(np.int64) - s * span)

        size = 0
        for b in common.tidied(bs):
            for h1, h2, _, _ in _in_parts(common.utf8(b.column(0)), width):
                if len(h1):
                    held.append(cells(h1, h2, n_cells))
                    size += len(h1)
                if size >= HELD:
                    yield from common.batches(send(), schema, 16)
                    held, size = [], 0
        if held:
            yield from common.batches(send(), schema, 16)

    def merge(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table: dict[int, np.ndarray] = {}
        for b in bs:
            for s, once, more in zip(*(b.column(i).to_pylist() for i in range(3))):
                seen = table.setdefault(s, np.zeros(span, dtype=np.uint8))
                for x in (once, more):
                    at = unpack_ascending(x)
                    seen[at] = np.minimum(seen[at] + 1, 2)
        yield from common.batches(((s, zlib.compress(np.packbits(x == 2, bitorder="little").tobytes(), 1), None) for s, x in table.items()), schema, 1)

    ddl = "segment int, once binary, more binary"
    merged = docs.select("text").mapInArrow(count, ddl).repartitionById(DEPTH * per_row, "segment").mapInArrow(merge, ddl)
    out = np.zeros((DEPTH * per_row, span // 8), dtype=np.uint8)
    for row in merged.toLocalIterator(prefetchPartitions=False) if per_row > 64 else merged.collect():
        out[row["segment"]] = np.frombuffer(zlib.decompress(row["once"]), dtype=np.uint8)
    return n_cells, out.reshape(DEPTH, -1)


def kept_by(bitmap: np.ndarray, n_cells: int, h1: np.ndarray, h2: np.ndarray) -> np.ndarray:
    keep = np.ones(len(h1), dtype=bool)
    for row, c in zip(bitmap, cells(h1, h2, n_cells)):
        keep &= (row[c >> 3] >> (c & 7).astype(np.uint8) & 1).astype(bool)
    return keep


def repeats(docs: DataFrame, width: int = WINDOW) -> DataFrame:
    """doc_id, key (of the given rows) and ranges of words (binary, 32-bit pairs of first and last + 1) covered by windows that also start in a lesser document."""
    spark = docs.sparkSession
    # a word takes two bytes at least, and the words before the last WINDOW - 1 start no window
    n_windows = docs.agg(F.sum(F.greatest(F.octet_length("text") / 6 - width, F.lit(0))).alias("n")).first()["n"] or 0
    n_cells, bitmap = sketch(docs, int(n_windows), width)
    shared = common.broadcast(spark, bitmap)
    n_buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), int(n_windows) // BUCKET_WINDOWS)
    schema = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("data", pa.binary())])

    def local(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in common.tidied(bs):
            ids = np.array([_NULL_ID if i is None else i for i in b.column(0).to_pylist()], dtype=np.int64)
            keys = b.column(2).to_numpy()
            kept = [tuple(x[kept_by(shared.value, n_cells, part[0], part[1])] for x in part) for part in _in_parts(common.utf8(b.column(1)), width)]
            h1, h2, owner, at = (np.concatenate(x) for x in zip(*(kept or [_windows([], width)])))
            rows: list[tuple[int, int, bytes]] = []
            if len(h1):
                doc, key = ids[owner], keys[owner]
                late, first = _split(h1, h2, doc)
                rows += [(k, 1, _pack(None, None, d, t, starts)) for k, d, t, starts in _dealt(doc[late], key[late], at[late], n_buckets)]
                first = np.sort(first)  # back in the order of the texts, where places are close to each other
                h1, h2, doc, key, at = h1[first], h2[first], doc[first], key[first], at[first]
                bucket = (h1 >> np.uint64(40)) % np.uint64(n_buckets)
                order = np.argsort(bucket, kind="stable")
                ends = np.searchsorted(bucket[order], np.arange(n_buckets + 1))
                for k in np.flatnonzero(np.diff(ends)):
                    i = order[ends[k] : ends[k + 1]]
                    rows.append((int(k), 0, _pack(h1[i], (h2[i] >> np.uint64(32)).astype("<u4"), doc[i], key[i], at[i])))
            yield from common.batches(iter(rows), schema, 100)

    def settle(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Of a bucket's windows, those that are late; marks for documents pass."""
        held = []
        for b in common.tidied(bs):
            done = []
            for bucket, kind, data in zip(*(b.column(i).to_pylist() for i in range(3))):
                if kind:
                    done.append((bucket, 1, data))
                else:
                    held.append(_unpack(data))
            yield from common.batches(iter(done), schema, 100)
        if held:
            h1, h2, doc, key, at = (np.concatenate(x) for x in zip(*held))
            held.clear()
            late, _ = _split(h1, h2, doc)
            yield from common.batches(((k, 1, _pack(None, None, d, t, starts)) for k, d, t, starts in _dealt(doc[late], key[late], at[late], n_buckets)), schema, 100)

    def gather(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """All marks of the documents dealt here, as ranges of covered words."""
        held = [_unpack(data)[2:] for b in bs for data in b.column(2).to_pylist()]
        if held:
            doc, key, at = (np.concatenate(x) for x in zip(*held))
            yield from common.batches(_ranges(doc, key, at, width), out, 1000)

    out = pa.schema([("doc_id", pa.int64()), ("key", pa.int64()), ("ranges", pa.binary())])
    ddl = "bucket int, kind int, data binary"
    sent = docs.select("doc_id", "text", "key").mapInArrow(local, ddl).repartitionById(n_buckets, "bucket").mapInArrow(settle, ddl)
    found = sent.repartitionById(n_buckets, "bucket").mapInArrow(gather, "doc_id long, key long, ranges binary")
    return found.select(F.when(F.col("doc_id") != _NULL_ID, F.col("doc_id")).alias("doc_id"), "key", "ranges")


def with_key(docs: DataFrame) -> DataFrame:
    """Rows with key, which rows of one identifier share if they have one text; 0 where no identifier is null or stands in two rows, so that it takes no room."""
    plain = docs.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1 or doc_id is null").isEmpty()
    return docs.withColumn("key", F.lit(0).cast("long") if plain else F.xxhash64("doc_id", "text"))


def _pack(h1: np.ndarray | None, h2: np.ndarray | None, doc: np.ndarray, key: np.ndarray, at: np.ndarray) -> bytes:
    """Entries whose equal documents are next to each other: hashes if any, names, keys and counts of documents, and places as gaps."""
    new = np.flatnonzero(np.concatenate(([True], (doc[1:] != doc[:-1]) | (key[1:] != key[:-1]))))
    counts = np.diff(np.append(new, len(doc)))
    at = at.astype(np.int64)
    gaps = np.diff(at, prepend=0)
    gaps[new] = at[new]
    wide = (gaps < 0) | (gaps >= 0xFFFF)
    short = np.where(wide, 0xFFFF, gaps).astype("<u2")
    head = np.array([len(doc), len(new), 0 if h1 is None else 1, int(wide.sum())], dtype="<u4").tobytes()
    hashes = b"" if h1 is None else h1.astype("<u8").tobytes() + h2.astype("<u4").tobytes()
    return head + hashes + doc[new].astype("<i8").tobytes() + key[new].astype("<i8").tobytes() + counts.astype("<u4").tobytes() + short.tobytes() + at[wide].astype("<u4").tobytes()


def _unpack(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    n, m, hashed, w = np.frombuffer(data, dtype="<u4", count=4).tolist()
    p = 16
    h1 = np.frombuffer(data, dtype="<u8", count=n * hashed, offset=p)
    h2 = np.frombuffer(data, dtype="<u4", count=n * hashed, offset=p + 8 * n * hashed)
    p += 12 * n * hashed
    names = np.frombuffer(data, dtype="<i8", count=m, offset=p)
    keys = np.frombuffer(data, dtype="<i8", count=m, offset=p + 8 * m)
    counts = np.frombuffer(data, dtype="<u4", count=m, offset=p + 16 * m)
    gaps = np.frombuffer(data, dtype="<u2", count=n, offset=p + 20 * m).astype(np.int64)
    new = np.cumsum(counts.astype(np.int64)) - counts
    # a document's first place and places too far on are absolute: they restart the sum
    fixed = np.zeros(n, dtype=bool)
    fixed[new] = True
    wide = gaps == 0xFFFF
    gaps[wide] = np.frombuffer(data, dtype="<u4", count=w, offset=p + 20 * m + 2 * n)
    fixed |= wide
    sums = np.cumsum(gaps)
    starts = np.flatnonzero(fixed)
    base = (sums - gaps)[starts]
    at = sums - base[np.cumsum(fixed) - 1]
    return h1, h2, np.repeat(names, counts), np.repeat(keys, counts), at


def _dealt(doc: np.ndarray, key: np.ndarray, at: np.ndarray, n: int) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """Marks by the place of their documents: (place, documents, keys, starts) in order of these."""
    to = (doc ^ key) % n
    order = np.lexsort((at, key, doc, to))
    to, doc, key, at = to[order], doc[order], key[order], at[order]
    edges = np.flatnonzero(np.concatenate(([True], to[1:] != to[:-1], [True]))) if len(to) else np.empty(0, dtype=int)
    for lo, hi in zip(edges[:-1], edges[1:]):
        yield int(to[lo]), doc[lo:hi], key[lo:hi], at[lo:hi]


def _ranges(doc: np.ndarray, key: np.ndarray, at: np.ndarray, width: int) -> Iterator[tuple[int, int, bytes]]:
    """(document, key, pairs of first and last + 1 words that its windows cover)."""
    order = np.lexsort((at, key, doc))
    doc, key, at = doc[order], key[order], at[order]
    other = (doc[1:] != doc[:-1]) | (key[1:] != key[:-1])
    new = np.concatenate(([True], other | (at[1:] > at[:-1] + width)))
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(doc)) - 1
    pairs = np.stack([at[first], at[last] + width], axis=1).astype("<u4")
    edges = np.append(np.flatnonzero(np.concatenate(([True], other))[first]), len(first))
    for lo, hi in zip(edges[:-1], edges[1:]):
        yield int(doc[first[lo]]), int(key[first[lo]]), pairs[lo:hi].tobytes()


def _split(h1: np.ndarray, h2: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Entries whose window also is in a lesser document of these, and those of the least document."""
    order = np.lexsort((doc, h2, h1))
    a, b, d = h1[order], h2[order], doc[order]
    new = np.concatenate(([True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])))
    least = d[np.flatnonzero(new)][np.cumsum(new) - 1]
    return order[d > least], order[d == least]


def remove_repeats(docs: DataFrame, width: int = WINDOW, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = (), changed_only: bool = False, batch_bytes: int = SETTLED_BYTES) -> DataFrame:
    """doc_id, n_words, n_removed, kept_text (kept words joined by a blank) and the columns of keep. With changed_only, kept_text is null where no word goes."""
    common.prepare(docs.sparkSession, batch_bytes)
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), *[c for c in keep if c != "text"])
    docs = with_key(docs)
    found = common.stored(repeats(docs, width), "repeats")
    size = found.agg(F.sum(F.length("ranges") + 64).alias("n")).first()["n"] or 0

    @F.arrow_udf("n_words long, n_removed long, kept_text string")
    def cut(texts: pa.Array, ranges: pa.Array) -> pa.Array:
        common.entering()
        total, removed, kept = [], [], []
        for text, spans in zip(common.utf8(texts), ranges.to_pylist()):
            words = words_of(text)
            total.append(len(words))
            if spans:
                left, last = [], 0
                for lo, hi in np.frombuffer(spans, dtype="<u4").reshape(-1, 2).tolist():
                    left += words[last:lo]
                    last = hi
                words = left + words[last:]
            removed.append(total[-1] - len(words))
            kept.append(None if changed_only and not removed[-1] else b" ".join(words).decode())
        return pa.StructArray.from_arrays([pa.array(total, pa.int64()), pa.array(removed, pa.int64()), pa.array(kept, pa.string())], ["n_words", "n_removed", "kept_text"])

    found = found.withColumnsRenamed({"doc_id": "_id", "key": "_key"})
    if size <= BROADCAST_BYTES:
        found = F.broadcast(found)
    joined = docs.join(found, (F.col("key") == F.col("_key")) & F.col("doc_id").eqNullSafe(F.col("_id")), "left")
    return joined.withColumn("_cut", cut.asNondeterministic()("text", "ranges")).select("doc_id", *keep, "_cut.n_words", "_cut.n_removed", "_cut.kept_text")
