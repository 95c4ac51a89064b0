"""Operator 9: shortest-pack-first packing over the length histogram.

Long documents are cut into whole sequences and a rest, so every piece has 1 to
LENGTH ids and the histogram has LENGTH bins at any size of the corpus. Lengths
are placed longest first, all pieces of one length at a time: they go to the
open packing pattern that is filled least, as long as they fit, and the counts
of the patterns change, not single packs. Pieces then find their place by rank:
the n-th piece of a length takes the n-th place that the patterns hold for it.

Inputs: a document without ids has no piece; nulls in the identifier are kept.
Equal rows are packed each on its own. An empty table gives an empty table.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common
from .tokens import ENCODED_BYTES, encode_texts, id_bytes

LENGTH = 2048
#: Pieces of texts whose ids a worker keeps (120 MB).
CACHE_PIECES = 600_000
PIECES = "doc_id long, start long, length long, doc_tokens long, ids binary, part int, local_rank long"


def shortest_pack_first(counts: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Patterns (piece lengths in order of placing) and how many sequences follow each.

    Each length closes, splits or opens a bounded number of patterns, so there
    are at most a few for each length, whatever the counts are.
    """
    done: list[tuple[tuple[int, ...], int]] = []
    open_: list[tuple[int, int, tuple[int, ...], int]] = []  # fill, serial, pattern, count
    serial = 0
    for length in sorted((n for n, c in counts.items() if c and n), reverse=True):
        left = counts[length]
        back = []
        while left:
            if open_ and open_[0][0] + length <= capacity:
                fill, _, pattern, count = heapq.heappop(open_)
                each = min((capacity - fill) // length, max(1, left // count))
                used = min(count, left // each)
                if used < count:
                    serial += 1
                    back.append((fill, serial, pattern, count - used))
                left -= used * each
                serial += 1
                back.append((fill + each * length, serial, pattern + (length,) * each, used))
                if used < count:  # what is left may still go to the remainder
                    for x in back:
                        heapq.heappush(open_, x)
                    back = []
            else:
                for x in back:
                    heapq.heappush(open_, x)
                back = []
                if open_ and open_[0][0] + length <= capacity:
                    continue
                serial += 1
                heapq.heappush(open_, (length, serial, (length,), left))
                left = 0
        for x in back:
            heapq.heappush(open_, x)
        # patterns that no later length can fit are closed early
        while open_ and open_[0][0] + 1 > capacity:
            _, _, pattern, count = heapq.heappop(open_)
            done.append((pattern, count))
    done += [(pattern, count) for _, _, pattern, count in open_]
    return sorted(done, reverse=True)


def places(patterns: list[tuple[tuple[int, ...], int]]) -> dict[int, np.ndarray]:
    """For each length, rows (first rank, first sequence, pieces of that length in a pattern, offset of the first), in rank order."""
    out: dict[int, list[tuple[int, int, int, int]]] = {}
    taken: dict[int, int] = {}
    sequence = 0
    for pattern, count in patterns:
        at = 0
        runs: dict[int, list[int]] = {}
        for n in pattern:
            runs.setdefault(n, []).append(at)
            at += n
        for n, offsets in runs.items():
            out.setdefault(n, []).append((taken.get(n, 0), sequence, len(offsets), offsets[0]))
            taken[n] = taken.get(n, 0) + len(offsets) * count
        sequence += count
    return {n: np.array(rows, dtype=np.int64) for n, rows in out.items()}


def cut_documents(docs: DataFrame, tokenizer_path: str, end_id: int = 1, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text", cache_pieces: int = CACHE_PIECES, batch_bytes: int = ENCODED_BYTES) -> DataFrame:
    """Encode texts and cut them into pieces; ids are little-endian 32-bit. part and local_rank count equal lengths within a task."""
    common.prepare(docs.sparkSession, batch_bytes)
    schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("doc_tokens", pa.int64()), ("ids", pa.binary()), ("part", pa.int32()), ("local_rank", pa.int64())])

    def cut(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, ranks = TaskContext.get().partitionId(), {}
        width = id_bytes(tokenizer_path, cache_pieces)
        end = int(end_id).to_bytes(width, "little")

        def rows():
            for b in common.tidied(bs, "tokens"):
                for doc_id, raw in zip(b.column(0).to_pylist(), encode_texts(tokenizer_path, b.column(1), cache_pieces)):
                    ids = np.frombuffer(raw + end, dtype=f"<u{width}").astype("<u4")
                    for at in range(0, len(ids), length):
                        piece = ids[at : at + length]
                        n = len(piece)
                        ranks[n] = ranks.get(n, -1) + 1
                        yield doc_id, at, n, len(ids), piece.tobytes(), part, ranks[n]

        yield from common.batches(rows(), schema, 500)

    taken = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return taken.mapInArrow(cut, PIECES)


def pack(pieces: DataFrame, length: int = LENGTH) -> DataFrame:
    """Add sequence_id and offset to pieces (length, part, local_rank and any other columns;
    columns of the names that it adds are replaced).

    Pieces are stored first, so that the ranks of their tasks hold. The histogram has at most `length` rows and is all that reaches the driver;
    the table of places that goes to executors is bounded by it as well.
    """
    pieces = common.stored(pieces.drop("sequence_id", "offset", "before", "_rank", "_place"), "pieces")
    by_part = pieces.groupBy("length", "part").agg(F.count("*").alias("n"))
    by_part = common.stored(by_part, "lengths")
    counts = {r["length"]: r["n"] for r in by_part.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    table = places(shortest_pack_first(counts, length))
    earlier = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    bases = by_part.select("length", "part", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("before"))
    ranked = pieces.join(bases, ["length", "part"]).withColumn("_rank", F.col("before") + F.col("local_rank")).drop("before")
    shared = common.broadcast(pieces.sparkSession, table)

    @F.arrow_udf("sequence_id long, offset long")
    def place(lengths: pa.Array, ranks: pa.Array) -> pa.Array:
        n, r = lengths.to_numpy(), ranks.to_numpy()
        seq, off = np.empty(len(n), dtype=np.int64), np.empty(len(n), dtype=np.int64)
        for k in np.unique(n):
            at = np.flatnonzero(n == k)
            t = shared.value[int(k)]
            row = t[np.searchsorted(t[:, 0], r[at], side="right") - 1]
            seq[at] = row[:, 1] + (r[at] - row[:, 0]) // row[:, 2]
            off[at] = row[:, 3] + (r[at] - row[:, 0]) % row[:, 2] * k
        return pa.StructArray.from_arrays([pa.array(seq), pa.array(off)], ["sequence_id", "offset"])

    return ranked.withColumn("_place", place("length", "_rank")).select(*pieces.columns, "_place.sequence_id", "_place.offset")


def padding(packed: DataFrame, length: int = LENGTH) -> DataFrame:
    """Sequences, ids and padding; a sequence whose fill is a power of two is not padded."""
    fills = packed.groupBy("sequence_id").agg(F.sum("length").alias("fill"))
    pad = F.when(F.col("fill").bitwiseAND(F.col("fill") - 1) == 0, 0).otherwise(length - F.col("fill"))
    return fills.agg(F.count("*").alias("n_sequences"), F.sum("fill").alias("n_ids"), F.sum(pad).alias("n_padding"))
