"""The queries opN_<name>, each one operator over its whole table, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, common, decontaminate, fingerprint, language, neardup, packing, quality, sharding, sstable, substring


def op1_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.documents(spark, sf_dir)
    manifest = sstable.write_token_shards(docs, common.tokenizer_path("byte_bpe_50k.json"), common.shared_dir(spark, "tokens"), end_id=0)
    return sstable.read_token_shards(manifest).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.documents(spark, sf_dir)
    held_out = F.coalesce(language.remainder("doc_id", 5) == 0, F.lit(False))
    model = language.fit(docs.where(~held_out))
    return language.identify(docs, model).select("doc_id", held_out.alias("held_out"), "lang_pred", "score")


def op3_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(common.documents(spark, sf_dir), width=2, percent=80)


def op4_two_pass_shuffle(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.documents(spark, sf_dir).select("doc_id", "text")
    text = F.coalesce(F.col("text"), F.lit(""))
    return sharding.shards(docs, 24).select("doc_id", F.col("_size").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = substring.remove_repeats(common.documents(spark, sf_dir))
    return found.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))


def op6_chat_repair(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.repair(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    found = decontaminate.find_hits(common.documents(spark, sf_dir), items)
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def op8_weighted_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.compare_with_next(common.documents(spark, sf_dir))


def op9_pack_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = packing.cut_documents(common.documents(spark, sf_dir), common.tokenizer_path("word_bpe_49k.json"), end_id=1)
    digest = pieces.withColumn("ids_crc32", F.crc32("ids")).drop("ids")
    return packing.pack(digest).select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")


def op10_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.documents(spark, sf_dir)
    held_out = F.coalesce(language.remainder("doc_id", 4) == 2, F.lit(False))
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where("quality is not null").select("doc_id", "quality")
    field = quality.fit(docs.where(~held_out).select("doc_id", "text").join(labels, "doc_id"))
    return quality.score(docs, field).select("doc_id", held_out.alias("held_out"), "score", "predicted")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_token_shards, op2_language_id, op3_minhash_near_dedup, op4_two_pass_shuffle, op5_substring_dedup, op6_chat_repair, op7_decontamination, op8_weighted_fingerprints, op9_pack_sequences, op10_line_quality)
}

#: The words of a text by the contracts' patterns, with A to Z lowered where they say so.
_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_SPACED, _LETTERED = r"[^\x20\x09-\x0D]+", r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"

ORACLE: dict[str, str] = {
    "op3_minhash_near_dedup": f"""with recursive w as (select doc_id, regexp_extract_all({_LOWER}, '{_SPACED}') as w from documents),
        s as materialized (select distinct doc_id, array_to_string(w[i:i + 1], ' ') as s from (select doc_id, w, unnest(generate_series(1, greatest(1, len(w) - 1))) as i from w where len(w) > 0)),
        n as (select doc_id, count(*) as n from s group by doc_id),
        c as materialized (select a.doc_id as x, b.doc_id as y, count(*) as c from s a join s b on a.s = b.s and a.doc_id < b.doc_id group by 1, 2),
        l as materialized (select x, y from c join n p on p.doc_id = x join n q on q.doc_id = y where 100 * c >= 80 * (p.n + q.n - c)),
        e as (select x as a, y as b from l union all select y, x from l),
        r as (select a as id, a as other from e union select r.id, e.b from r join e on e.a = r.other),
        m as (select id, min(other) as c from r group by id)
        select w.doc_id, coalesce(n.n, 0) as n_shingles, coalesce(m.c, w.doc_id) as component_id, coalesce(m.c, w.doc_id) = w.doc_id as kept from w left join n on n.doc_id = w.doc_id left join m on m.id = w.doc_id""",
    "op5_substring_dedup": f"""with w as materialized (select doc_id, regexp_extract_all(coalesce(text, ''), '{_SPACED}') as w from documents),
        g as materialized (select doc_id, i, array_to_string(w[i:i + 12], ' ') as g from (select doc_id, w, unnest(generate_series(1, len(w) - 12)) as i from w where len(w) >= 13)),
        f as (select g, min(doc_id) as least from g group by g),
        c as (select distinct doc_id, unnest(generate_series(i, i + 12)) as p from g join f using (g) where doc_id > least),
        t as (select doc_id, unnest(w) as word, generate_subscripts(w, 1) as p from w),
        k as (select t.doc_id, string_agg(word, ' ' order by t.p) as kept, count(*) as n from t left join c on c.doc_id = t.doc_id and c.p = t.p where c.p is null group by t.doc_id)
        select w.doc_id, len(w.w) as n_words, len(w.w) - coalesce(k.n, 0) as n_removed, sha256(coalesce(k.kept, '')) as kept_sha256 from w left join k on k.doc_id = w.doc_id""",
    "op7_decontamination": f"""with d as materialized (select doc_id, regexp_extract_all({_LOWER}, '{_LETTERED}') as w from documents),
        b as (select item_id::varchar as item_id, regexp_extract_all({_LOWER}, '{_LETTERED}') as w from benchmark),
        x as materialized (select distinct item_id, n, array_to_string(w[i:i + n - 1], ' ') as g from (select item_id, w, least(10, len(w)) as n, unnest(generate_series(1, greatest(1, len(w) - 9))) as i from b where len(w) > 0)),
        o as (select doc_id, n, w, unnest(generate_series(1, len(w) - n + 1)) as i from d, (select distinct n from x) where len(w) >= n),
        h as materialized (select o.doc_id, o.i, o.n, x.item_id from o join x on x.n = o.n and x.g = array_to_string(o.w[o.i:o.i + o.n - 1], ' ')),
        c as (select doc_id, count(*) as n from (select distinct doc_id, unnest(generate_series(i, i + n - 1)) as p from h) group by doc_id),
        t as (select doc_id, count(*) as n, string_agg(item_id, ',' order by item_id) as items from (select distinct doc_id, item_id from h) group by doc_id)
        select d.doc_id, len(d.w) as n_words, coalesce(c.n, 0) as n_hit, coalesce(t.n, 0) as n_items, sha256(coalesce(t.items, '')) as items_sha256, coalesce(c.n, 0) > 0 as contaminated from d left join c on c.doc_id = d.doc_id left join t on t.doc_id = d.doc_id""",
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLE)
