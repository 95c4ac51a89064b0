"""Operator 7: benchmark decontamination with a generalised suffix automaton.

The automaton over the words of all test items accepts each run of words that
stands in any of them. The words of a document go through it one by one, and it
keeps the longest run ending there that an item holds. A run of at least WINDOW
words makes its words hits; so does a whole item of fewer words. Words outside
the items' vocabulary only reset the automaton, so the stretches between them
are taken at once, and those too short for any window are left out.

Items are dealt into blocks of at most BLOCK_WORDS words (or one longer item),
one automaton each. An automaton has at most two states and three transitions
for a word, about 350 bytes in all, so a worker holds about 50 MB whatever the
number of items; copies of an item share the automaton's states. Where items
fill several blocks, each block's hits are found by a scan of its own, only
rows that are hit are written, and they are put together by identifier and
text at the end.

Inputs: nulls have no words; an item without words marks nothing; identical
items are all counted; extra columns are ignored; rows of one identifier, or of
none, are judged each by its own text.
"""

from __future__ import annotations

from array import array
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

WINDOW = 10
BLOCK_WORDS = 150_000
#: Rows that several blocks hit which are broadcast to the documents (about 1 KB each); more are joined by a shuffle.
BROADCAST_ROWS = 20_000
#: An upper-case letter becomes its lower case; any other ASCII character but digits and letters becomes a blank.
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c > 127 else 32 for c in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(_FOLD).split() if text else []


class ItemAutomaton:
    """Suffix automaton of several word sequences, with the windows that end in each state."""

    def __init__(self, items: Iterable[tuple[str, list[bytes]]], window: int = WINDOW) -> None:
        self.window = window
        self.ids: list[str] = []
        self.next: list[dict[int, int]] = [{}]
        self.link, self.longest = [-1], [0]
        self.vocabulary: dict[bytes, int] = {}
        ends: list[list[tuple[int, int]]] = []
        for item_id, words in items:
            if not words:
                continue
            k = len(self.ids)
            self.ids.append(item_id)
            at, path = 0, []
            for w in words:
                at = self._extend(at, self.vocabulary.setdefault(w, len(self.vocabulary)))
                path.append(at)
            ends.append([(s, k) for s in path])
            if len(words) < window:
                ends[-1] = [(path[-1], ~k)]  # a short item counts only as a whole
        self._mark(ends, [len(w) for _, w in items if w] if isinstance(items, list) else [])

    def _extend(self, last: int, c: int) -> int:
        if c in self.next[last]:
            q = self.next[last][c]
            return q if self.longest[q] == self.longest[last] + 1 else self._split(last, c, q)
        new = self._state(self.longest[last] + 1, {})
        p = last
        while p >= 0 and c not in self.next[p]:
            self.next[p][c] = new
            p = self.link[p]
        if p < 0:
            self.link[new] = 0
        else:
            q = self.next[p][c]
            self.link[new] = q if self.longest[q] == self.longest[p] + 1 else self._split(p, c, q)
        return new

    def _state(self, longest: int, edges: dict[int, int]) -> int:
        self.next.append(edges)
        self.link.append(0)
        self.longest.append(longest)
        return len(self.next) - 1

    def _split(self, p: int, c: int, q: int) -> int:
        clone = self._state(self.longest[p] + 1, dict(self.next[q]))
        self.link[clone] = self.link[q]
        while p >= 0 and self.next[p].get(c) == q:
            self.next[p][c] = clone
            p = self.link[p]
        self.link[q] = clone
        return clone

    def _mark(self, ends: list[list[tuple[int, int]]], lengths: list[int]) -> None:
        """For each state: windows(state) are the items with a window that its runs of WINDOW words or more end in; shorts, whole short items by length."""
        self.lengths = lengths
        self.state_items: dict[int, set[int]] = {}
        self.shorts: dict[int, list[tuple[int, int]]] = {}
        for path in ends:
            for state, k in path:
                if k < 0:
                    # the state whose runs include the item's whole length
                    s = state
                    while self.longest[self.link[s]] >= self.lengths[~k]:
                        s = self.link[s]
                    self.shorts.setdefault(s, []).append((self.lengths[~k], ~k))
                    continue
                s = state
                while s > 0 and self.longest[s] >= self.window:
                    held = self.state_items.setdefault(s, set())
                    if k in held:
                        break
                    held.add(k)
                    s = self.link[s]
        # the nearest ancestor with short items, so a step looks at one entry only
        self.short_at = [-1] * len(self.next)
        for s in sorted(range(len(self.next)), key=self.longest.__getitem__):
            self.short_at[s] = s if s in self.shorts else self.short_at[self.link[s]] if s else -1
        self.at_window = list(range(len(self.next)))
        for s in sorted(range(1, len(self.next)), key=self.longest.__getitem__):
            if self.longest[self.link[s]] >= self.window:
                self.at_window[s] = self.at_window[self.link[s]]
        self.least = min([min(n, self.window) for n in lengths], default=self.window)
        self._compact()

    def _compact(self) -> None:
        """One table of transitions, and plain arrays, in place of many small objects."""
        self.width = max(1, len(self.vocabulary))
        self.step = {s * self.width + c: to for s, edges in enumerate(self.next) for c, to in edges.items()}
        kept = set(self.at_window)
        self.state_items = {s: tuple(sorted(found)) for s, found in self.state_items.items() if s in kept}
        self.link, self.longest, self.short_at, self.at_window = (array("i", x) for x in (self.link, self.longest, self.short_at, self.at_window))
        del self.next

    def scan(self, words: list[bytes], hit: np.ndarray) -> set[int]:
        """Mark hit words; the items with occurring windows."""
        get = self.vocabulary.get
        codes = np.array([get(w, -1) for w in words], dtype=np.int64)
        gaps = np.concatenate(([-1], np.flatnonzero(codes < 0), [len(codes)]))
        found: set[int] = set()
        for g in np.flatnonzero(np.diff(gaps) > self.least):
            lo, hi = int(gaps[g]) + 1, int(gaps[g + 1])
            self._stream(codes[lo:hi].tolist(), lo, hit, found)
        return found

    def _stream(self, codes: list[int], base: int, hit: np.ndarray, found: set[int]) -> None:
        step, width, link, longest, short_at, window = self.step.get, self.width, self.link, self.longest, self.short_at, self.window
        state = length = 0
        for i, c in enumerate(codes):
            to = step(state * width + c)
            while to is None and state:
                state = link[state]
                length = longest[state]
                to = step(state * width + c)
            if to is None:
                length = 0
                continue
            state = to
            length += 1
            if length >= window:
                hit[base + i - window + 1 : base + i + 1] = True
                found.update(self.state_items[self.at_window[state]])  # the items that hold the last `window` words
            s = short_at[state]
            while s > 0:
                for n, k in self.shorts[s]:
                    if n <= length:
                        hit[base + i - n + 1 : base + i + 1] = True
                        found.add(k)
                s = short_at[link[s]]


def build(items: Iterable[tuple[str, str | None]], window: int = WINDOW, block_words: int = BLOCK_WORDS) -> Iterator[ItemAutomaton]:
    """Automata over blocks of items."""
    held: list[tuple[str, list[bytes]]] = []
    size = 0
    for item_id, text in items:
        words = words_of(text.encode() if text is not None else None)
        if held and size + len(words) > block_words:
            yield ItemAutomaton(held, window)
            held, size = [], 0
        held.append((item_id, words))
        size += len(words)
    if held:
        yield ItemAutomaton(held, window)


HIT = "n_words long, n_hit long, items array<string>, spans array<array<int>>, kept_text string"


def find_hits(docs: DataFrame, items: DataFrame, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text", item_id_col: str = "item_id", item_text_col: str = "text", keep: tuple[str, ...] = (), block_words: int = BLOCK_WORDS) -> DataFrame:
    """Per document: n_words, n_hit, the item_ids with occurring windows (sorted as strings), spans [first, last] of hit words, and kept_text, the text without them (null if nothing is hit); `text` and the columns of keep stay.

    Items reach the driver as a stream, a block at a time.
    """
    spark = docs.sparkSession
    common.prepare(spark)
    stream = items.select(F.col(item_id_col).cast("string").alias("item"), F.col(item_text_col).cast("string").alias("body")).where("body is not null").orderBy("item", "body").toLocalIterator()
    docs = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"), *keep)
    blocks = build(((r["item"], r["body"]) for r in stream), window, block_words)
    ahead, before, nothing = next(blocks, ItemAutomaton([], window)), None, F.lit(None).cast(f"struct<{HIT.replace(' ', ':').replace(',:', ',')}>")
    while (following := next(blocks, None)) is not None:
        part = docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("_key")).withColumn("_hit", _scan(common.broadcast(spark, ahead))("text", nothing))
        part = common.stored(part.where("_hit.n_hit > 0").select("doc_id", "_key", "_hit.items", "_hit.spans").distinct(), "hits")
        before, ahead = part if before is None else before.unionByName(part), following
    scan = _scan(common.broadcast(spark, ahead))
    if before is None:
        out = docs.withColumn("_hit", scan("text", nothing))
    else:
        merged = before.groupBy(F.col("doc_id").alias("_id"), "_key").agg(F.array_distinct(F.flatten(F.collect_list("items"))).alias("_items"), F.flatten(F.collect_list("spans")).alias("_spans"))
        merged = common.stored(merged, "merged")
        if merged.count() <= BROADCAST_ROWS:
            merged = F.broadcast(merged)
        on = (F.xxhash64("doc_id", "text") == F.col("_key")) & F.col("doc_id").eqNullSafe(F.col("_id"))
        known = F.when(F.col("_items").isNotNull(), F.struct(F.lit(None).cast("long").alias("n_words"), F.lit(None).cast("long").alias("n_hit"), F.col("_items").alias("items"), F.col("_spans").alias("spans"), F.lit(None).cast("string").alias("kept_text")))
        out = docs.join(merged, on, "left").withColumn("_hit", scan("text", known)).select(*docs.columns, "_hit")
    return out.select("*", "_hit.n_words", "_hit.n_hit", "_hit.items", "_hit.spans", "_hit.kept_text").drop("_hit")


def _scan(shared):
    kind = pa.struct([("n_words", pa.int64()), ("n_hit", pa.int64()), ("items", pa.list_(pa.string())), ("spans", pa.list_(pa.list_(pa.int32()))), ("kept_text", pa.string())])

    @F.arrow_udf(HIT)
    def scan(texts: pa.Array, before: pa.Array) -> pa.Array:
        common.entering()
        rows = []
        for raw, old in zip(common.utf8(texts), before.to_pylist()):
            words = words_of(raw)
            hit = np.zeros(len(words) + 2, dtype=bool)
            found = shared.value.scan(words, hit[1:-1]) if words else set()
            names = {shared.value.ids[k] for k in found}
            for lo, hi in old["spans"] if old else ():
                hit[lo + 1 : hi + 2] = True
            edges = np.flatnonzero(hit[1:] != hit[:-1]).tolist()
            names.update(old["items"] if old else ())
            spans = [[a, b - 1] for a, b in zip(edges[::2], edges[1::2])]
            rows.append({"n_words": len(words), "n_hit": int(hit.sum()), "items": sorted(names), "spans": spans, "kept_text": cleaned(raw, spans) if spans else None})
        return pa.array(rows, type=kind)

    return scan.asNondeterministic()  # else a filter on the result would run it once more


def cleaned(raw: bytes, spans: list[list[int]]) -> str:
    """The text without its hit words, as the original reads between them."""
    folded, at, places = raw.translate(_FOLD), 0, []
    for w in folded.split():
        at = folded.index(w, at)
        places.append((at, at + len(w)))
        at += len(w)
    out, last = [], 0
    for lo, hi in spans:
        out.append(raw[last : places[lo][0]])
        last = places[hi][1]
    return (b"".join(out) + raw[last:]).decode()
