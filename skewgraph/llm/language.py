"""Operator 2: language identification by words first, then character n-grams.

A word of the model scores its log frequency in each language. An unseen word
falls back to its n-grams of 5 characters, and to shorter ones while none of
them is known. A document's log likelihoods are the sums over its words, and
the score is the posterior share of the best language, where the sums are
scaled to EVIDENCE words so that long texts don't all score exactly 1.

The model is fitted on about TRAIN_DOCS labelled documents, shared out evenly
between the languages (LANGUAGE_DOCS of each at most, LEAST_DOCS at least, where
there are so many), taken by a hash of the identifier. It knows every language,
and every word and n-gram of these documents that stands there MIN_COUNT times;
each language has a frequency of its own for each. So the sample bounds the
model at any size of the corpus. Every document is scored whole.

Inputs: a text that is null or has no letter gets `und` and score 0, as do all
texts if nothing is labelled. Ties go to the language that sorts first.
"""

from __future__ import annotations

import re
import sys
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

#: Labelled documents of the sample: in all, and of one language at most and at least.
TRAIN_DOCS, LANGUAGE_DOCS, LEAST_DOCS = 20_000, 1000, 50
#: Terms that the sample has less often are as good as unseen.
MIN_COUNT = 2
GRAM = 5
EVIDENCE = 40
CACHE_WORDS = 100_000

words_of = re.compile(r"[^\W\d_]+").findall


def grams(word: str, n: int) -> list[str]:
    padded = f" {word} "
    return [padded[i : i + n] for i in range(len(padded) - n + 1)] if n > 1 else list(word)


class LanguageModel:
    """Rows of log frequencies, and the row of each word and n-gram; row 0 says nothing."""

    def __init__(self, languages: list[str], words: dict[tuple[str, str], int], gram_counts: dict[tuple[str, str], int]) -> None:
        """words and gram_counts: counts by (language, word or n-gram)."""
        self.languages = sorted(languages)
        place = {x: i for i, x in enumerate(self.languages)}
        rows = [np.zeros((1, len(place)), dtype=np.float32)]

        def table(counts: dict[tuple[str, str], int]) -> dict[str, int]:
            first = sum(map(len, rows))
            at: dict[str, int] = {}
            for (language, term), _ in counts.items():
                if language in place:
                    at.setdefault(term, first + len(at))
            found = np.full((len(at), len(place)), 0.5)
            for (language, term), n in counts.items():
                if language in place:
                    found[at[term] - first, place[language]] += n
            rows.append(np.log(found / (found.sum(axis=0) + 1)).astype(np.float32))
            return at

        self.words = table(words)
        self.levels = {n: table({k: c for k, c in gram_counts.items() if len(k[1]) == n}) for n in range(GRAM, 0, -1)}
        self.rows = np.concatenate(rows)
        self.cache: dict[str, int] = {}
        self.extra = np.zeros((0, len(place)), dtype=np.float32)

    def _backed_off(self, word: str) -> np.ndarray:
        """The mean row of the longest n-grams of which any is known."""
        for n, table in self.levels.items():
            known = [table[g] for g in grams(word, n) if g in table]
            if known:
                return self.rows[known].mean(axis=0)
        return self.rows[0]

    def sums(self, counted: Counter) -> np.ndarray:
        """Log likelihood of counted words in each language."""
        get = self.words.get
        at = np.fromiter((get(w, -1) for w in counted), dtype=np.int64, count=len(counted))
        n = np.fromiter(counted.values(), dtype=np.float64, count=len(counted))
        seen = at >= 0
        total = n[seen] @ self.rows[at[seen]]
        unseen = [w for w, s in zip(counted, seen.tolist()) if not s]
        if unseen:
            if len(self.cache) + len(unseen) > CACHE_WORDS:
                self.cache = {}
            if len(self.extra) < CACHE_WORDS + len(unseen):
                self.extra = np.resize(self.extra, (CACHE_WORDS + len(unseen), len(self.languages))) if len(self.extra) else np.zeros((CACHE_WORDS + len(unseen), len(self.languages)), dtype=np.float32)
            for w in unseen:
                if w not in self.cache:
                    self.extra[len(self.cache)] = self._backed_off(w)
                    self.cache[w] = len(self.cache)
            total = total + n[~seen] @ self.extra[[self.cache[w] for w in unseen]]
        return total

    def predict(self, text: str | None) -> tuple[str, float]:
        counted = Counter(words_of(text.lower())) if text else None
        if not counted or not self.languages:
            return "und", 0.0
        sums = self.sums(counted)
        sums = sums * min(1.0, EVIDENCE / sum(counted.values()))
        best = int(np.argmax(sums))
        return self.languages[best], float(1 / np.exp(sums - sums[best]).sum())


def _count(df: DataFrame, kind: str) -> DataFrame:
    """Rows lang, term, n: words of texts, or n-grams of counted words; added up batch by batch before they are shuffled."""
    schema = pa.schema([("lang", pa.string()), ("term", pa.string()), ("n", pa.int64())])

    def count(bs: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in common.tidied(bs):
            found: dict[str, Counter] = {}
            if kind == "words":
                for lang, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                    found.setdefault(lang, Counter()).update(words_of(text.lower()))
            else:
                for lang, word, n in zip(*(b.column(i).to_pylist() for i in range(3))):
                    c = found.setdefault(lang, Counter())
                    for k in range(1, GRAM + 1):
                        for g in grams(word, k):
                            c[g] += n
            yield from common.batches(((lang, t, n) for lang, c in found.items() for t, n in c.items()), schema, 20_000)

    return df.mapInArrow(count, "lang string, term string, n long").groupBy("lang", "term").agg(F.sum("n").alias("n"))


def fit(labelled: DataFrame, max_docs: int = TRAIN_DOCS, language_docs: int = LANGUAGE_DOCS, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", min_count: int = MIN_COUNT) -> LanguageModel:
    """Fit on about max_docs rows with a language and a text."""
    spark = labelled.sparkSession
    common.prepare(spark)
    rows = labelled.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).where("lang is not null and text is not null")
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    each = max(LEAST_DOCS, min(language_docs, max_docs // max(1, len(sizes))))
    if any(n > each for n in sizes.values()):
        bounds = spark.createDataFrame([(lang, min(1 << 31, int(each / n * (1 << 31)))) for lang, n in sizes.items()], "lang string, bound long")
        rows = rows.join(F.broadcast(bounds), "lang").where(F.pmod(F.xxhash64("id", F.lit(2)), F.lit(1 << 31)) < F.col("bound"))
    counted = common.stored(_count(rows.select("lang", "text"), "words"), "words")

    def known(df: DataFrame) -> dict[tuple[str, str], int]:
        often = df.groupBy("term").agg(F.sum("n").alias("all")).where(F.col("all") >= min_count).select("term")
        # columns, as an object for each row would take the driver several times the memory
        got = df.join(often, "term").select("lang", "term", "n").toArrow()
        out = {}
        for b in got.to_batches():
            langs = map(sys.intern, b.column(0).to_pylist())
            out.update(zip(zip(langs, b.column(1).to_pylist()), b.column(2).to_pylist()))
        return out

    model = LanguageModel(list(sizes), known(counted), known(common.stored(_count(counted, "grams"), "grams")))
    common.trim()
    return model


def identify(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred, score of every row."""
    common.prepare(docs.sparkSession)
    shared = common.broadcast(docs.sparkSession, model)

    @F.arrow_udf("lang_pred string, score double")
    def predict(texts: pa.Array) -> pa.Array:
        common.entering()
        found = [shared.value.predict(t) for t in texts.to_pylist()]
        return pa.StructArray.from_arrays([pa.array([x for x, _ in found], pa.string()), pa.array([y for _, y in found], pa.float64())], ["lang_pred", "score"])

    return docs.select(F.col(id_col).alias("doc_id"), predict.asNondeterministic()(F.col(text_col)).alias("p")).select("doc_id", "p.lang_pred", "p.score")


def remainder(id_col: str, n: int) -> Column:
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % n
