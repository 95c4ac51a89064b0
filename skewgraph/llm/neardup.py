"""Operator 3: near-duplicate documents by circulant MinHash.

A document is its set of word shingles. Hashed shingles pass one permutation of
the 32-bit numbers; then a second, shifted circularly by k places, gives the
k-th coordinate as the least value of the set. BANDS bands of ROWS coordinates
make candidates of documents that agree in a band (at similarity 0.8 a pair is
missed with a chance of 8 in a million), and a link counts only when the full
shingle sets of the texts reach the limit.

Groups of copies: equal sets are one class and stand for one document from the
start. In a bucket, all members are compared with its least one, not with each
other. Links within a component change nothing, so from then on only members of
different components of a bucket meet: those outside the bucket's largest
component (few, in a group of near copies) first with LEADERS members of that
component, then, as far as they are still apart, with all other members, block
by block, by products of incidence matrices, of which only links that join two
components come out. Whatever proposed a link, the words of both texts confirm it.

Hot keys: an identifier that is in more than HOT_PAIRS pairs has its text (or
sketch) copied under as many salts as keep a task's share at that number; rows
of a large class of copies meet their class in a join whose large side adaptive
execution splits.

Small tables: bounds on rows are known as the operator goes, and a table of few
rows is written by few tasks. Components of few links take one task.

Inputs: a null text or one without words is an empty set and linked with
nothing; one of fewer words than a shingle is one shingle. Repeated rows are
copies; rows of one identifier with different texts are one document, linked by
either text, and n_shingles is each row's own. A null identifier is linked with
nothing. Empty tables give empty ones.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import connected_components
from . import common

ROWS, BANDS = 8, 64
#: Coordinates of the sketch that tells hopeless candidates before texts are read.
SKETCH = 256
SHINGLE = 5
PERCENT = 80
_STEP = np.uint64(0x9E3779B97F4A7C15)
#: Shingles of a document that are permuted at once.
CHUNK = 512
CACHE_TEXTS = 2000
#: Members of a bucket's largest component that all others of the bucket are compared with, before blocks are.
LEADERS = 4
#: Members, and shingles, that are compared with as many at once.
BLOCK, BLOCK_SHINGLES = 512, 1 << 20
#: Members whose blocks a task compares.
TASK_MEMBERS = 4000
#: Pairs of one identifier that share a salt.
HOT_PAIRS = 256
#: Identifiers that are broadcast to pick their texts (8 bytes each); more are joined by a shuffle.
BROADCAST_IDS = 2_000_000
#: Links whose components one task finds; more take rounds of star contractions.
LOCAL_LINKS = 500_000
#: Rows with texts, and documents with their bands, that a task takes at least.
TASK_TEXTS, TASK_BANDS = 1024, 1024


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of the 64-bit numbers that spreads bits."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(common.LOWER_ASCII).split() if text else []


def word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), dtype=np.uint64, count=len(words))


def shingle_hashes(words: list[bytes], width: int) -> np.ndarray:
    """Sorted distinct hashes of a document's shingles."""
    if not words:
        return np.empty(0, dtype=np.uint64)
    h = word_hashes(words)
    n = max(1, len(h) - width + 1)
    acc = np.zeros(n, dtype=np.uint64)
    for i in range(min(width, len(h))):
        acc = mix64(acc * _STEP + h[i : i + n])
    return np.unique(acc)


def signature(shingles: np.ndarray, k: int = ROWS * BANDS) -> np.ndarray:
    """The k circulant coordinates of a non-empty set."""
    # the first permutation: the hashes are mixed already; the second starts with
    # a product, and (x + k) m = x m + k m, so shifts by k cost one sum
    placed = (shingles >> np.uint64(32)).astype(np.uint32) * np.uint32(0x7FEB352D)
    shift = (np.arange(k, dtype=np.uint32) * np.uint32(0x7FEB352D))[:, None]
    least = np.full(k, 0xFFFFFFFF, dtype=np.uint32)
    for at in range(0, len(placed), CHUNK):
        x = placed[None, at : at + CHUNK] + shift
        x ^= x >> np.uint32(15)
        x *= np.uint32(0x846CA68B)
        np.minimum(least, x.min(axis=1), out=least)
    return least


def band_keys(sig: np.ndarray, rows: int = ROWS) -> np.ndarray:
    table = sig.reshape(-1, rows).astype(np.uint64)
    acc = np.arange(len(table), dtype=np.uint64) * _STEP
    for i in range(rows):
        acc = mix64(acc * _STEP + table[:, i])
    return acc.view(np.int64)


def sign(docs: DataFrame, width: int = SHINGLE) -> DataFrame:
    """doc_id, n_shingles, a 128-bit hash of the set (h1, h2) and its band keys; stored."""
    schema = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("h1", pa.int64()), ("h2", pa.int64()), ("bands", pa.list_(pa.int64())), ("sketch", pa.binary())])

    def run(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[bytes, tuple] = {}

        def row(text: bytes | None) -> tuple:
            key = xxhash.xxh3_128_digest(text or b"")
            if key not in seen:
                s = shingle_hashes(words_of(text), width)
                d = xxhash.xxh3_128_digest(s.tobytes())
                sig = signature(s) if len(s) else None
                if len(seen) >= CACHE_TEXTS:
                    seen.clear()
                seen[key] = (len(s), int.from_bytes(d[:8], "big", signed=True), int.from_bytes(d[8:], "big", signed=True), None if sig is None else band_keys(sig), None if sig is None else sig[:SKETCH].astype(np.uint8).tobytes())
            return seen[key]

        for b in common.tidied(bs):
            yield common.batch_of([(i, *row(t)) for i, t in zip(b.column(0).to_pylist(), common.utf8(b.column(1)))], schema)

    return common.stored(docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_shingles long, h1 long, h2 long, bands array<long>, sketch binary"), "signatures")


def _similar(width: int, percent: int):
    @F.arrow_udf("boolean")
    def similar(a: pa.Array, b: pa.Array) -> pa.Array:
        common.entering()
        out, last, kept = [], None, None
        for x, y in zip(common.utf8(a), common.utf8(b)):
            if y != last:
                last, kept = y, frozenset(_shingles(words_of(y), width))
            s = set(_shingles(words_of(x), width))
            both = len(s & kept)
            out.append(100 * both >= percent * (len(s) + len(kept) - both) if s or kept else False)
        return pa.array(out, type=pa.bool_())

    return similar


def _shingles(words: list[bytes], width: int):
    if not words:
        return []
    if len(words) <= width:
        return [tuple(words)]
    return zip(*(words[i:] for i in range(width)))


def least_agreeing(percent: int, k: int = SKETCH) -> int:
    """Coordinates that agree for a pair at the limit, less six and a half deviations: fewer mean that it is below, but for one in ten billion."""
    p = percent / 100
    return max(0, int(k * p - 6.5 * (k * p * (1 - p)) ** 0.5))


def _agreeing(least: int):
    @F.arrow_udf("boolean")
    def agreeing(a: pa.Array, b: pa.Array) -> pa.Array:
        if not len(a):
            return pa.array([], type=pa.bool_())
        x, y = (np.frombuffer(b"".join(c.to_pylist()), dtype=np.uint8).reshape(len(c), -1) for c in (a, b))
        return pa.array((x == y).sum(axis=1) >= least)

    return agreeing


def beside(pairs: DataFrame, rows: int, values: DataFrame, key: str) -> DataFrame:
    """Stored pairs (a, b), so many rows, with the columns of values, whose doc_id is the pair's key. Hot keys are salted."""
    values = values.withColumnRenamed("doc_id", key)
    hot = common.stored(pairs.groupBy(key).agg(F.ceil(F.count("*") / HOT_PAIRS).alias("_salts")).where("_salts > 1"), "hot", rows // HOT_PAIRS)
    n = hot.count()
    if not n:
        return pairs.join(values, key)
    if n <= BROADCAST_IDS:
        hot = F.broadcast(hot)
    salts = F.coalesce("_salts", F.lit(1).cast("long"))
    left = pairs.join(hot, key, "left").withColumn("_salt", F.pmod(F.xxhash64("a", "b"), salts)).drop("_salts")
    right = values.join(hot, key, "left").withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), salts - 1))).drop("_salts")
    return left.join(right, [key, "_salt"]).drop("_salt")


def promising(pairs: DataFrame, signed: DataFrame, percent: int) -> DataFrame:
    """Those of the stored candidate pairs whose sizes and signatures are like enough to be worth reading their texts; stored."""
    n = pairs.count()
    if not n:
        return pairs
    sketches = signed.where("n_shingles > 0 and doc_id is not null").select("doc_id", "n_shingles", "sketch").distinct()
    half = common.stored(beside(pairs, n, sketches.withColumnsRenamed({"sketch": "sa", "n_shingles": "na"}), "a"), "half", n)
    both = beside(half, n, sketches.withColumnsRenamed({"sketch": "sb", "n_shingles": "nb"}), "b")
    found = both.where(100 * F.least("na", "nb") >= percent * F.greatest("na", "nb")).where(_agreeing(least_agreeing(percent))("sa", "sb")).select("a", "b").distinct()
    return common.stored(found, "promising", n)


def _texts(docs: DataFrame, ids: DataFrame, n: int) -> DataFrame:
    """doc_id, text of these n distinct stored ids; repeated rows count once."""
    if n <= BROADCAST_IDS:
        ids = F.broadcast(ids)
    return docs.where("doc_id is not null").join(ids, "doc_id", "left_semi").select("doc_id", "text").distinct()


def verify(pairs: DataFrame, docs: DataFrame, width: int, percent: int) -> DataFrame:
    """Those of the stored pairs (a, b) whose whole shingle sets are similar enough; stored."""
    n = pairs.count()
    if not n:
        return pairs
    needed = common.stored(pairs.select(F.col("a").alias("doc_id")).unionByName(pairs.select(F.col("b").alias("doc_id"))).distinct(), "needed", 2 * n)
    ids = needed.count()
    texts = common.stored(_texts(docs, needed, ids), "texts", ids, TASK_TEXTS)
    half = common.stored(beside(pairs, n, texts.withColumnRenamed("text", "ta"), "a"), "half", n, TASK_TEXTS)
    both = beside(half, n, texts.withColumnRenamed("text", "tb"), "b")
    return common.stored(both.where(_similar(width, percent)("ta", "tb")).select("a", "b").distinct(), "links", n)


def joining_links(reps: np.ndarray, components: np.ndarray, sets: list[np.ndarray], minor: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Of the similar pairs of a minor member and any other with different components, one for each pair of components."""
    n = np.array([len(s) for s in sets])
    member = np.repeat(np.arange(len(sets)), n)
    _, code, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = count[code] > 1
    member, code = member[shared], code[shared]
    order = np.argsort(code, kind="stable")
    member, code = member[order], np.unique(code[order], return_inverse=True)[1]
    rows = np.flatnonzero(minor)
    both = np.zeros((len(rows), len(sets)), dtype=np.float32)
    for lo in range(0, int(code[-1]) + 1 if len(code) else 0, 4096):
        i, j = np.searchsorted(code, (lo, lo + 4096))
        x = np.zeros((len(sets), 4096), dtype=np.float32)
        x[member[i:j], code[i:j] - lo] = 1
        both += x[rows] @ x.T
    similar = 100 * both >= percent * (n[rows, None] + n[None, :] - both)
    found: dict[tuple[int, int], tuple[int, int]] = {}
    for i, j in np.argwhere(similar & (components[rows, None] != components[None, :])).tolist():
        i = rows[i]
        one, two = sorted(((int(components[i]), int(reps[i])), (int(components[j]), int(reps[j]))))
        found.setdefault((one[0], two[0]), (one[1], two[1]))
    return list(found.values())


def _in_bins(compare, schema: pa.Schema):
    """A function of the rows of a bin (_bin, _group and others, in order of the group) that compares group by group."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("_group")
        group = table.column("_group").to_numpy()
        edges = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1], [True]))).tolist()
        out = []
        for lo, hi in zip(edges, edges[1:]):
            out += compare(table.slice(lo, hi - lo))
        return pa.Table.from_batches([common.batch_of(out, schema)])

    return run


def _links_within(open_: DataFrame, docs: DataFrame, width: int, percent: int) -> DataFrame:
    """Links (a, b) between components of buckets, as rows key, rep, n, c, big (the bucket's largest component)."""
    rows = open_.count()
    needed = common.stored(open_.select(F.col("rep").alias("doc_id")).distinct(), "needed", rows)
    ids = needed.count()

    @F.arrow_udf("binary")
    def shingled(texts: pa.Array) -> pa.Array:
        common.entering()
        return pa.array([shingle_hashes(words_of(t), width).tobytes() for t in common.utf8(texts)], type=pa.binary())

    sets = common.stored(_texts(docs, needed, ids).select(F.col("doc_id").alias("rep"), shingled("text").alias("hashes")).distinct(), "sets", ids, TASK_TEXTS)
    minor = F.col("c") != F.col("big")

    def blocks(which) -> object:
        count, sum_ = F.sum(F.when(which, 1).otherwise(0)), F.sum(F.when(which, F.col("n")).otherwise(0))
        return F.greatest(F.lit(1).cast("long"), F.ceil(count / BLOCK), F.ceil(sum_ / BLOCK_SHINGLES))

    sized = open_.join(open_.groupBy("key").agg(blocks(F.lit(True)).alias("nb"), blocks(minor).alias("mb")), "key")
    own, whole = F.col("nb") * F.col("mb") == 1, F.sequence(F.lit(0).cast("long"), F.col("mb") - 1)
    members = sized.select("key", "rep", "c", (minor & own).alias("minor"), F.pmod(F.xxhash64("rep"), "nb").alias("q"), F.explode(whole).alias("p"))
    others = sized.where(minor & ~own).select("key", "rep", "c", F.lit(True).alias("minor"), F.pmod(F.xxhash64(F.lit(1), "rep"), "mb").alias("p"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("nb") - 1)).alias("q"))
    dealt = members.unionByName(others).select("rep", "c", "minor", F.xxhash64("key", "p", "q").alias("_group"))
    dealt = common.stored(dealt, "dealt", rows)
    bins = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), dealt.count() // TASK_MEMBERS)

    def compare(t: pa.Table) -> list[tuple[int, int]]:
        c, minors = t.column("c").to_numpy(), t.column("minor").to_numpy(zero_copy_only=False)
        if not minors.any() or (c == c[0]).all():
            return []
        return joining_links(t.column("rep").to_numpy(), c, [np.frombuffer(h, dtype=np.uint64) for h in t.column("hashes").to_pylist()], minors, percent)

    found = dealt.withColumn("_bin", F.pmod("_group", F.lit(bins))).join(sets, "rep").groupBy("_bin").applyInArrow(_in_bins(compare, pa.schema([("a", pa.int64()), ("b", pa.int64())])), "a long, b long")
    return found.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def _apart(buckets: DataFrame, rows: int, links: DataFrame) -> DataFrame:
    """Of the so many rows of buckets (key, rep, n, lead: all have met their least member) those whose members are in several components: key, rep, n, c, big (the bucket's largest component)."""
    found = common.stored(connected_components(links, "a", "b", local_edges=LOCAL_LINKS), "components").withColumnRenamed("id", "rep")
    placed = common.stored(buckets.where("rep <> lead").join(found, "rep", "left").select("key", "rep", "n", F.coalesce("component", "rep").alias("c")), "placed", rows)
    largest = placed.groupBy("key", "c").agg(F.count("*").alias("k")).groupBy("key").agg(F.max(F.struct("k", (-F.col("c")).alias("c"))).alias("x"), F.count("*").alias("components"))
    spanning = largest.where("components > 1").select("key", (-F.col("x.c")).alias("big"))
    return common.stored(placed.join(spanning, "key"), "open", rows)


def near_duplicates(docs: DataFrame, width: int = SHINGLE, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row."""
    common.prepare(docs.sparkSession)
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    signed = sign(docs, width)
    rows = signed.count()
    linked = (F.col("n_shingles") > 0) & F.col("doc_id").isNotNull()
    filled = signed.where(linked)
    classes = common.stored(filled.groupBy("h1", "h2").agg(F.min("doc_id").alias("rep")), "classes", rows)
    alone = signed.where(~linked).select("doc_id", "n_shingles", F.lit(None).cast("long").alias("rep"))
    own = common.gathered(filled.select("doc_id", "n_shingles", "h1", "h2").join(classes, ["h1", "h2"]).select("doc_id", "n_shingles", "rep"), rows)
    members = common.stored(own.unionByName(alone), "members")
    # an identifier with several texts links their classes
    shared = members.where("rep is not null").groupBy("doc_id").agg(F.min("rep").alias("b"), F.max("rep").alias("a")).where("a > b").select("a", "b")
    reps = filled.select("h1", "h2", F.col("doc_id").alias("rep"), F.col("n_shingles").alias("n"), "bands").join(classes, ["h1", "h2", "rep"]).select("rep", "n", F.explode("bands").alias("key"))
    # buckets of one class are no candidates
    sizes = reps.groupBy("key").agg(F.min("rep").alias("lead"), F.max("rep").alias("greatest")).where("lead < greatest").drop("greatest")
    buckets = common.stored(reps.join(sizes, "key").distinct(), "buckets", rows, TASK_BANDS)
    n = buckets.count()

    def confirmed(pairs: DataFrame, most: int) -> DataFrame:
        return verify(promising(common.stored(pairs.distinct(), "pairs", most), signed, percent), docs, width, percent)

    links = confirmed(buckets.where("rep <> lead").select(F.col("rep").alias("a"), F.col("lead").alias("b")), n).unionByName(common.stored(shared, "shared", rows))
    open_ = _apart(buckets, n, links)
    if apart := open_.count():
        # members outside the largest component meet some of it; the order is one for all buckets, so that these mostly are the same few
        order = F.struct(F.xxhash64(F.lit(3), "rep"), "rep")
        first = open_.where("c = big").groupBy("key").agg(F.min(order).alias("x0"), *[F.min(F.when(F.pmod(F.xxhash64(F.lit(4), "rep"), F.lit(LEADERS)) == i, order)).alias(f"x{i}") for i in range(1, LEADERS)])
        met = open_.where("c <> big").join(first.select("key", F.explode(F.array_compact(F.array_distinct(F.array(*[f"x{i}" for i in range(LEADERS)])))).alias("x")), "key")
        links = links.unionByName(confirmed(met.select(F.greatest("rep", "x.rep").alias("a"), F.least("rep", "x.rep").alias("b")), LEADERS * apart))
        open_ = _apart(buckets, n, links)
        if apart := open_.count():
            within = common.stored(_links_within(open_, docs, width, percent), "within", apart)
            links = links.unionByName(verify(within, docs, width, percent))
    found = connected_components(links, "a", "b", local_edges=LOCAL_LINKS)
    joined = common.gathered(members.join(found.withColumnRenamed("id", "rep"), "rep", "left"), rows)
    component = F.coalesce("component", "rep", "doc_id")
    return joined.select("doc_id", "n_shingles", component.alias("component_id"), component.eqNullSafe(F.col("doc_id")).alias("kept"))
