"""One query for each corpus operator, with the parameters of production, over its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from boxmine.llm.common import read

SQL: dict[str, str] = {}


def op4_bloom_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    from boxmine.llm.url_filter import judge_urls

    return judge_urls(read(spark, sf_dir, "pages").select("page_id", "url"), "url", URL_RULES).select("page_id", "host", "path", "rule", "verdict")


URL_RULES = [("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/")]

SQL["op4_bloom_cascade"] = """
WITH rules(what, rhost, rpath) AS (VALUES ('block', 'com', '/en/'), ('allow', 'example.com', '/en/7'), ('allow', 'net', '/de/'), ('block', 'example.net', '/de/8'), ('block', 'org', '/es/')),
urls AS (SELECT page_id, translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
  regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 2) AS path FROM pages),
best AS (SELECT u.page_id, u.host, u.path, arg_max(rhost || rpath, length(rhost || rpath)) AS rule, arg_max(what, length(rhost || rpath)) AS what
  FROM urls u LEFT JOIN rules ON (u.host = rhost OR ends_with(u.host, '.' || rhost)) AND starts_with(u.path, rpath) GROUP BY ALL)
SELECT page_id, host, path, rule, coalesce(what, 'allow') AS verdict FROM best
"""


def op7_hash_ring(spark: SparkSession, sf_dir: str) -> DataFrame:
    from boxmine.llm.sharding import shard_rows

    text = F.coalesce("text", F.lit(""))
    rows = read(spark, sf_dir, "documents").select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text).alias("text_crc32"))
    out = shard_rows(rows, "doc_id", [F.col("doc_id"), F.col("text_crc32"), F.col("size")], shards=16)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op5_orc_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    from boxmine.llm.common import fresh_path
    from boxmine.llm.token_files import digest, write_ids

    path = fresh_path(spark, "tokens")
    write_ids(read(spark, sf_dir, "documents"), "doc_id", "text", tokenizer_path(), path)
    return digest(spark, path)


def tokenizer_path() -> str:
    from boxmine import _tokenizer_assets

    return str(_tokenizer_assets.path("word_bpe_49k.json"))


def op9_cross_parsing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from boxmine.llm.language import predict, reference_samples, train

    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "lang", (F.coalesce(F.crc32(F.col("doc_id").cast("string")), F.lit(0)) % 3 == 1).alias("held_out"))
    model = train(reference_samples(docs.where(~F.col("held_out")), "lang", "text", "doc_id"))
    return predict(docs.drop("lang"), "text", model).select("doc_id", "held_out", "lang_pred", "score")


def op10_decision_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    from boxmine.llm.common import written
    from boxmine.llm.quality import base_failed, learn_from, verdict, with_stats

    stats = written(with_stats(read(spark, sf_dir, "documents"), "text", ["doc_id"]), "stats")
    rules = learn_from(stats, read(spark, sf_dir, "labels"))
    return stats.withColumn("base_failed", base_failed()).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & verdict(rules)).alias("kept"))


def op6_pigeonhole(spark: SparkSession, sf_dir: str) -> DataFrame:
    from boxmine.llm.decontaminate import find_items

    return find_items(read(spark, sf_dir, "documents"), "doc_id", "text", read(spark, sf_dir, "benchmark"), "item_id", "text")


def op8_deletion_variants(spark: SparkSession, sf_dir: str) -> DataFrame:
    from boxmine.llm.simhash import hex_digits, near_duplicates

    out = near_duplicates(read(spark, sf_dir, "documents"), "doc_id", "text")
    return out.select("doc_id", hex_digits("fingerprint").alias("fingerprint"), "component_id")


def op1_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    from boxmine.llm.common import written
    from boxmine.llm.mixing import cycle, mix, word_count

    rows = written(read(spark, sf_dir, "documents").select("doc_id", "source", word_count("text").alias("size")), "sizes")
    out = mix(rows, "doc_id", "source", "size", cycle(3, 1, 2), share=1.5)
    return out.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


def op2_contexts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from boxmine.llm.pii import KINDS, find_pii, in_order, listed, tagged

    out = find_pii(read(spark, sf_dir, "documents"), "doc_id", "text")
    base = F.concat(*[tagged(k) for k in KINDS])
    counts = [F.size(k).cast("long").alias(f"n_{k}") for k in KINDS]
    return out.select("doc_id", *counts, F.sha2(listed(base), 256).alias("base_sha256"), listed(in_order(F.concat(base, F.col("more")))).alias("spans"), F.size("more").cast("long").alias("n_discovered"))


def op3_run_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    from boxmine.llm.repeats import removal

    return removal(read(spark, sf_dir, "documents"), "doc_id", "text")
