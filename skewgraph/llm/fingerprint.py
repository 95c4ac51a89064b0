"""Operator 8: document fingerprints by improved consistent weighted sampling.

A term is a word (ASCII capitals lowered), its weight the count in the text.
Each of SAMPLES coordinates draws for a term, from a generator seeded by the
term's hash, r and c from Gamma(2, 1) and a uniform b; the weight falls in step
t = floor(ln w / r + b), and the term's value is ln c - r (t - b + 1). The term
and step with the least value are the sample. Two texts take the same sample
with a chance equal to their generalised Jaccard similarity, the sum of lesser
weights over the sum of greater ones.

A fingerprint has 16 bits of each sample's hash, as hexadecimal digits; the
likeness of two is the share of samples that agree. Texts without words all
have the same fingerprint, which is unlike any other.

Inputs: null is the empty text. Rows with equal identifiers follow each other
in the order of their texts; null identifiers come first.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common
from .neardup import mix64

SAMPLES = 64
#: Distinct terms whose draws are held at once: 3 tables of 64 numbers of 4 bytes each.
HELD_TERMS = 15_000
#: Terms whose draws are made at once, so that they stay in the processor's cache.
CHUNK = 256
EMPTY = b"\xff\xff" * SAMPLES
_K = np.arange(1, SAMPLES + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)


def terms_of(text: str | None) -> Counter:
    return Counter(text.encode().translate(common.LOWER_ASCII).split()) if text else Counter()


class Draws:
    """The draws of a list of term hashes, one row each; value1 is a term's value at weight 1."""

    def __init__(self, hashes: np.ndarray) -> None:
        self.hashes = hashes
        shape = len(hashes), SAMPLES
        self.r, self.lnc, self.b, self.value1 = (np.empty(shape, dtype=np.float32) for _ in range(4))
        for at in range(0, len(hashes), CHUNK):
            self._fill(slice(at, at + CHUNK))

    def _fill(self, rows: slice) -> None:
        """Two 64-bit hashes a cell give four uniforms of 24 bits and one of 16."""
        x = self.hashes[rows, None] ^ _K[None, :]
        x *= np.uint64(0xFF51AFD7ED558CCD)
        x ^= x >> np.uint64(32)
        x *= np.uint64(0xC4CEB9FE1A85EC53)
        y = x ^ (x >> np.uint64(29))
        y *= np.uint64(0x9FB21C651E98DF25)
        y ^= y >> np.uint64(32)

        def product(z: np.ndarray) -> np.ndarray:
            """The product of two uniforms, from the high and the middle bits; minus its logarithm is Gamma(2, 1)."""
            u = (z >> np.uint64(40)).astype(np.float32)
            v = (z >> np.uint64(16)).astype(np.uint32) & np.uint32(0xFFFFFF)
            u += np.float32(0.5)
            u *= v.astype(np.float32) + np.float32(0.5)
            u *= np.float32(2**-48)
            return u

        r = -np.log(product(x))
        lnc = np.log(-np.log(product(y)))
        b = (y & np.uint64(0xFFFF)).astype(np.float32)
        b *= np.float32(2**-16)
        self.r[rows], self.lnc[rows], self.b[rows] = r, lnc, b
        self.value1[rows] = lnc - r * (1 - b)

    def least(self, at: np.ndarray, weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each sample the least value of the terms at these rows, and 16 bits of the hash of its term and step."""
        single = weights == 1
        one, many = at[single], at[~single]
        columns = np.arange(SAMPLES)
        best = np.full(SAMPLES, np.inf, dtype=np.float32)
        term, step = np.zeros(SAMPLES, dtype=np.int64), np.zeros(SAMPLES, dtype=np.int64)
        if len(one):
            v = self.value1[one]
            k = v.argmin(axis=0)
            best, term = v[k, columns], one[k]
        if len(many):
            r, b = self.r[many], self.b[many]
            t = np.floor(np.log(weights[~single]).astype(np.float32)[:, None] / r + b)
            v = self.lnc[many] - r * (t - b + 1)
            k = v.argmin(axis=0)
            less = v[k, columns] < best
            term, step = np.where(less, many[k], term), np.where(less, t[k, columns].astype(np.int64), step)
            best = np.where(less, v[k, columns], best)
        return best, mix64(mix64(self.hashes[term] + step.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)) + _K).astype(np.uint16)


def _of_many(counted: Counter) -> bytes:
    """The fingerprint of a text of any number of terms: the draws of HELD_TERMS of them are held at a time."""
    names, weights = list(counted), np.fromiter(counted.values(), dtype=np.int64, count=len(counted))
    best, print_ = np.full(SAMPLES, np.inf, dtype=np.float32), np.zeros(SAMPLES, dtype=np.uint16)
    for lo in range(0, len(names), HELD_TERMS):
        some = names[lo : lo + HELD_TERMS]
        draws = Draws(np.fromiter(map(xxhash.xxh3_64_intdigest, some), dtype=np.uint64, count=len(some)))
        value, bits = draws.least(np.arange(len(some)), weights[lo : lo + HELD_TERMS])
        less = value < best
        best, print_ = np.where(less, value, best), np.where(less, bits, print_)
    return print_.tobytes()


def fingerprints(texts: list[str | None]) -> list[bytes]:
    """Fingerprints of texts, in groups that share the draws of their terms."""
    out: list[bytes] = []
    group: list[Counter] = []
    seen: set[bytes] = set()

    def flush() -> None:
        names = list(seen)
        place = dict(zip(names, range(len(names))))
        if names:
            draws = Draws(np.fromiter(map(xxhash.xxh3_64_intdigest, names), dtype=np.uint64, count=len(names)))
        for c in group:
            if len(c) > HELD_TERMS:
                out.append(_of_many(c))
            elif c:
                at = np.fromiter(map(place.__getitem__, c), dtype=np.int64, count=len(c))
                out.append(draws.least(at, np.fromiter(c.values(), dtype=np.int64, count=len(c)))[1].tobytes())
            else:
                out.append(EMPTY)
        group.clear()
        seen.clear()

    for text in texts:
        counted = terms_of(text)
        group.append(counted)
        if len(counted) <= HELD_TERMS:
            seen.update(counted)
        if len(seen) >= HELD_TERMS:
            flush()
    flush()
    return out


def likeness(a: bytes, b: bytes) -> float:
    if a == EMPTY or b == EMPTY:
        return float(a == b)
    return float((np.frombuffer(a, dtype="<u2") == np.frombuffer(b, dtype="<u2")).mean())


def fingerprint_column(df: DataFrame, text_col: str = "text", name: str = "fingerprint") -> DataFrame:
    """The general form: a column with the fingerprint of each text."""
    common.prepare(df.sparkSession)

    @F.arrow_udf("string")
    def of(texts: pa.Array) -> pa.Array:
        common.entering()
        return pa.array([x.hex() for x in fingerprints(texts.to_pylist())])

    return df.withColumn(name, of(F.col(text_col).cast("string")))


def edited(text: str, following: str) -> str:
    """The last quarter of the characters gives way to as many first ones of the following text."""
    n = len(text) // 4
    return text[: len(text) - n] + following[:n]


_RESULT = "doc_id long, n_chars long, edited_sha256 string, fingerprint binary, edited_fingerprint binary, near_edited double, near_next double"
_KIND = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.binary()), ("edited_fingerprint", pa.binary()), ("near_edited", pa.float64()), ("near_next", pa.float64())])


def _compare(ids: list[int | None], texts: list[str], nexts: list[str]) -> list[tuple]:
    """Rows of documents that follow each other; the last of nexts follows them all. Texts and their edits share draws."""
    changed = [edited(t, n) for t, n in zip(texts, nexts)]
    prints = fingerprints([x for pair in zip(texts, changed) for x in pair] + [nexts[-1]])
    own, other = prints[0:-1:2], prints[1:-1:2]
    after = [*own[1:], prints[-1]]
    return [(i, len(t), hashlib.sha256(e.encode()).hexdigest(), p, q, likeness(p, q), likeness(p, n)) for i, t, e, p, q, n in zip(ids, texts, changed, own, other, after)]


def compare_with_next(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of each text and its edited text, and their likeness to each other and to the next document's.

    Documents are sorted by range once. Only the first and the last text of a
    range meet another range, in a join by the ranges' numbers.
    """
    common.prepare(docs.sparkSession)
    kind = _KIND.append(pa.field("part", pa.int32())).append(pa.field("first", pa.string())).append(pa.field("last", pa.string()))

    def run(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        first = last = None
        for b in common.tidied(bs):
            ids, texts = b.column(0).to_pylist(), [t or "" for t in b.column(1).to_pylist()]
            if not ids:
                continue
            first = texts[0] if last is None else first
            if last is not None:
                ids, texts = [last[0], *ids], [last[1], *texts]
            last = ids[-1], texts[-1]
            if len(ids) > 1:
                yield common.batch_of([(*x, None, None, None) for x in _compare(ids[:-1], texts[:-1], texts[1:])], kind)
        if last is not None:
            yield common.batch_of([(last[0], None, None, None, None, None, None, TaskContext.get().partitionId(), first, last[1])], kind)

    taken = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    found = common.stored(taken.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text").mapInArrow(run, _RESULT + ", part int, first string, last string"), "fingerprints")
    ends = found.where("part is not null")
    order = Window.orderBy("part")
    following = ends.select("part").select("part", F.lead("part").over(order).alias("n"), F.first("part").over(order).alias("least")).select("part", F.coalesce("n", "least").alias("n"))
    meeting = ends.select("doc_id", "part", "last").join(following, "part").join(ends.select(F.col("part").alias("n"), F.col("first").alias("following")), "n").select("doc_id", "last", "following")

    def meet(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in bs:
            ids, texts, nexts = (b.column(i).to_pylist() for i in range(3))
            yield common.batch_of([x for i, t, n in zip(ids, texts, nexts) for x in _compare([i], [t], [n])], _KIND)

    whole = found.where("part is null").select(*_KIND.names).unionByName(meeting.mapInArrow(meet, _RESULT))
    return whole.withColumns({c: F.lower(F.hex(c)) for c in ("fingerprint", "edited_fingerprint")})
