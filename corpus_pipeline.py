"""The corpus pipeline: language ID, near duplicates, repeated passages, benchmark passages, packing.

Each stage takes (spark, docs, sf_dir) and works on all that the one before
kept; all but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewgraph.llm import common, decontaminate, language, neardup, packing, substring

#: Documents whose language is no clearer than this go.
LEAST_LANGUAGE_SCORE = 0.4
#: Documents of which benchmark passages cover this share of the words go whole; others lose the passages.
MOST_COVERED = 0.5
#: Pieces of texts whose ids a worker keeps in packing, about 40 MB: executors hold what earlier stages made them grow to.
CACHE_PIECES = 200_000


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without letters, or of no clear language, go. Where no row has a language there is none to tell, and all with letters stay."""
    common.prepare(spark)
    model = common.broadcast(spark, language.fit(docs))

    @F.arrow_udf("boolean")
    def clear(texts):
        import pyarrow as pa

        common.entering()
        known = model.value
        if not known.languages:
            return pa.array([bool(t) and bool(language.words_of(t)) for t in texts.to_pylist()], type=pa.bool_())
        return pa.array([name != "und" and score >= LEAST_LANGUAGE_SCORE for name, score in map(known.predict, texts.to_pylist())], type=pa.bool_())

    return docs.where(clear("text"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The least document of each group of near duplicates stays, once if its row repeats."""
    found = common.stored(neardup.near_duplicates(docs), "neardup")
    rows = found.count()
    gone = common.stored(found.where("not kept and doc_id is not null").select("doc_id").distinct(), "gone", rows)
    if gone.count() <= neardup.BROADCAST_IDS:  # else the join shuffles both sides
        gone = F.broadcast(gone)
    repeated = common.stored(found.where("kept and doc_id is not null").groupBy("doc_id").count().where("count > 1").select("doc_id"), "repeated", rows)
    left = docs.join(gone, "doc_id", "left_anti").select(docs.columns)
    if repeated.isEmpty():
        return left
    once = left.join(repeated, "doc_id", "left_semi").select(docs.columns).dropDuplicates(["doc_id"])
    return left.join(repeated, "doc_id", "left_anti").select(docs.columns).unionByName(once)


def _with_row(docs: DataFrame) -> DataFrame:
    """doc_id, text, and the rest of the row in a struct, so that no column's name clashes with an operator's. The text stands there once."""
    rest = [c for c in docs.columns if c not in ("doc_id", "text")]
    return docs.select("doc_id", "text", F.struct(*rest, F.lit(0).alias("_filled")).alias("_row"))


def _with_text(found: DataFrame, docs: DataFrame, changed) -> DataFrame:
    """The rows of docs in found, with kept_text (and its length as n_chars) where changed."""
    values = {c: F.col(c) if c in ("doc_id", "text") else F.col("_row")[c] for c in docs.columns}
    values["text"] = F.when(changed, F.col("kept_text")).otherwise(F.col("text"))
    if "n_chars" in values:
        values["n_chars"] = F.when(changed, F.length("kept_text").cast(docs.schema["n_chars"].dataType)).otherwise(values["n_chars"])
    return found.select(*[v.alias(c) for c, v in values.items()])


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words of passages that a lesser document has go; documents with nothing left go whole."""
    found = substring.remove_repeats(_with_row(docs), keep=("text", "_row"), changed_only=True, batch_bytes=common.BATCH_BYTES)
    left = found.where("n_removed = 0 or n_removed < n_words")
    return _with_text(left, docs, F.col("n_removed") > 0)


def cut_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Benchmark passages go, and documents that are mostly such passages."""
    found = decontaminate.find_hits(_with_row(docs), spark.read.parquet(f"{sf_dir}/benchmark.parquet"), keep=("_row",))
    left = found.where(F.col("n_hit") <= MOST_COVERED * F.col("n_words"))
    return _with_text(left, docs, F.col("n_hit") > 0)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents' ids and their places in sequences."""
    pieces = packing.cut_documents(docs, common.tokenizer_path("word_bpe_49k.json"), end_id=1, cache_pieces=CACHE_PIECES, batch_bytes=common.BATCH_BYTES)
    return packing.pack(pieces.withColumn("ids_crc32", F.crc32("ids")).drop("ids")).drop("part", "local_rank")


STAGES = [
    ("language_id", identify_language),
    ("near_duplicates", drop_near_duplicates),
    ("repeated_passages", cut_repeats),
    ("benchmark_passages", cut_benchmark),
    ("packing", pack_sequences),
]

#: Language models, hashing of whole sets and tokenizers are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = common.stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
